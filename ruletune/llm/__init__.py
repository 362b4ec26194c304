"""Training-data operators: near duplicates, language, quality, toxicity, token counts, repetition, mixing,
decontamination, sharding and licence scans.  Nothing outside this subpackage imports it."""
