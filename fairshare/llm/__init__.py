"""Training-data operators: sharding, packing, archives, filters, duplicates and mixing."""
