"""Tables, example pairs, dirty relations, files."""
