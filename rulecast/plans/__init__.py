"""Rule language, normal forms, atomic rules and the dependency graph (driver side)."""
