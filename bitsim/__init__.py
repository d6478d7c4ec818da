"""bitsim: exact threshold search over bit-vector fingerprints on Spark."""
