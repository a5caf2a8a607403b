"""Attribute-set masks, FDs, canonical bytes, SQL functions."""
