"""NumPy kernels on compressed sets. No Spark here."""
