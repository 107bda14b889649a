"""Operators over node rows: encodings, shredding, structural joins, positions, updates."""
