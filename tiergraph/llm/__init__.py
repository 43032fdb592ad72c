"""Training-data operators: tokens, sharding, de-duplication, language, quality, mixing, media, licences."""
