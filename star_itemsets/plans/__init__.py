"""Whole minings: of a star, a snowflake, rules, baselines, measures and workloads."""
