"""Training-data operators: mixing, near-duplicates, licences, quality, tokens,
sharding, chat formatting and vector search.  Nothing else in the library
imports this subpackage."""
