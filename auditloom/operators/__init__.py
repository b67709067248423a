"""Operators on tables: generation, corruption, induction, scoring, evaluation and the alternatives to them."""
