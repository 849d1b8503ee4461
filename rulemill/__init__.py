"""Frequent itemsets, rules, taxonomies and sequences on Spark."""
