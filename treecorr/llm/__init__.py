"""Training-data operators: deduplication, quality, packing, formatting, search.  Nothing else in the library imports this."""
