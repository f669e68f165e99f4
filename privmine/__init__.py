"""Frequent itemsets under pure differential privacy, written for Spark."""
