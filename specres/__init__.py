"""A PySpark engine for lossless time-series compression by spectra and residuals."""
