"""Transactions and itemsets from event streams."""
