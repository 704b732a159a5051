"""Taggers: anything with fit and transform (sentences with chars in, the same with tags out)."""
