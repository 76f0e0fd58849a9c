"""Part of the rule-net engine."""
