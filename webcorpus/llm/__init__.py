"""Training-data operators (personal data, search, licences, packing, media, copies, quality, secrets, language, tokens)."""
