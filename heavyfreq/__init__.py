"""Frequent items and itemsets over large tables and streams, with bounded error."""
