"""Column functions, UDFs and table functions on itemsets."""
