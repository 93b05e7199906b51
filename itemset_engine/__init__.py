"""Exact frequent-itemset mining on Spark with compact prefix trees."""
