"""Training-data operators: dedup, filtering, scoring, sampling, packing and extraction."""
