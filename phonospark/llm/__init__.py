"""Training-data operators: toxicity, tokenizers, quality, deduplication, decontamination, secrets, fingerprints."""
