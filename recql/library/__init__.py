"""Graph queries built on the rule engine."""
