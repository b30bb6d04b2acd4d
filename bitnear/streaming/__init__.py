"""Selects over streams and the insert buffer fed by them."""
