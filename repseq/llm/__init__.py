"""Training-data operators: dedup, scoring, formatting, mixing, sharding and packing of documents."""
