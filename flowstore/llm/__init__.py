"""Training-data operators: mixing, fingerprints, PII, secrets, language ID, near-duplicates, token counts, LM scoring,
exact substring dedup and benchmark decontamination.  Nothing outside this subpackage imports it."""
