"""Training-data operators: fingerprints, archives, scoring, clean-up and encoding of document corpora."""
