"""Views on the given tables, adapters, generators and sinks."""
