"""Column expressions: geometry, scoring, the closeness rule; SQL registrations."""
