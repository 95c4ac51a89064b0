"""Training-data operators: token tables, language ID, near and substring
duplicates, sharding, chat formatting, decontamination, fingerprints, packing
and quality. Nothing outside this subpackage imports it."""
