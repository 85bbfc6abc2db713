"""Training-data operators: packing, fingerprints, mixing, search, licences, language, quality, ids, near copies, pages."""
