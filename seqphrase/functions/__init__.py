"""Column functions: characters, normalisation, tag codecs, spans."""
