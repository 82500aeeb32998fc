"""Multi-level frequent itemsets and association rules over taxonomies, on Spark."""
