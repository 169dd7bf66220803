"""Frequent itemsets and association rules over star and snowflake schemas, without building the join."""
