"""Plan builders: rewrites for point queries and predicates, time buckets for hot records, checked broadcasts."""
