"""Training-data operators (decontamination, packing, deduplication, ...); nothing else in the library imports this."""
