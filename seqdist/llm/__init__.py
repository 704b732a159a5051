"""Training-data operators: token output, decontamination, near-duplicates, mixing, repeats, quality, archives,
toxicity, licences and language.  Nothing outside this package imports it."""
