"""Joins on set-valued columns and the relational operators around them."""
