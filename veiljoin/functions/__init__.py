"""Column functions: keyed hashes, sizing measures, phonetic codes."""
