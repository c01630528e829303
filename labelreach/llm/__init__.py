"""Training-data operators: quality, search, sharding, licences, dedup, toxicity, packing, chat, BPE, WARC."""
