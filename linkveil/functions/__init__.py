"""Column expressions and closed forms: rules, distances, bounds, noise, hierarchies."""
