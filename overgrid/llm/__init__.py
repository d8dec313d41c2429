"""Training-data operators: filtering, deduplication, sharding, privacy, tokens and decontamination."""
