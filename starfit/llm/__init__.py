"""Training-data operators: decontamination, scoring, scans, dedup, packing, formatting."""
