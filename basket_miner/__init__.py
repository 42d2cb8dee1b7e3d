"""Exact frequent-itemset and association-rule mining over very large collections of baskets."""
