"""Search methods, measures, experiment workloads, oracle texts and the query catalogue."""
