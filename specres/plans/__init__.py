"""Plans: series and blocks, encoding and decoding, searches in SQL, workloads, measures and experiments."""
