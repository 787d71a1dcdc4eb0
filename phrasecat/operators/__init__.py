"""Operators: phrase scoring, word and phrase ranking, codes, clustering, measures, relational helpers."""
