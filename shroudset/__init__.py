"""Private release of frequent itemsets on Spark."""
