"""NumPy kernels over batches of equally long blocks; no Spark here."""
