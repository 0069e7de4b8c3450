"""Training-data operators: quality, deduplication, privacy, packing and identification over whole corpora."""
