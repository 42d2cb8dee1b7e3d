"""Operators on baskets: construction, bucket tables, candidates, counting, trimming, rules."""
