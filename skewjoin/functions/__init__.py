"""Column expressions: portable hashes, bucket and cuckoo addresses."""
