"""Signature schemes and the operators built on them."""
