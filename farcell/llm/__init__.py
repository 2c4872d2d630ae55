"""Training-data operators (scans, dedup, classifiers, packing). Nothing outside this folder imports it."""
