"""Analytical SQL over encrypted tables, split between a key-holding client zone and a ciphertext-only server zone."""
