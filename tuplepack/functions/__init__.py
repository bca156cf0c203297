"""Column-level building blocks: dictionaries, number lattices, buckets, samples, row ids, predicates."""
