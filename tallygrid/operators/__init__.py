"""Estimators: each a relational state, an associative fold and a closed form."""
