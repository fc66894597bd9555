"""Requests: parsing, binding, classification and normal form."""
