"""Column functions: normalisation, distances, window length."""
