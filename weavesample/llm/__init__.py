"""Training-data operators: secrets, contamination, toxicity, duplicates, quality, urls, mixing and sharding."""
