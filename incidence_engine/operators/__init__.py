"""Frontier operators: map over subsets, push between the two sides, prune, count, buckets."""
