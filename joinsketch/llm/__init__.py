"""Training-data operators: quality rules, packing, search, PII, BPE, licences, secrets, chat, sharding, near-dedup."""
