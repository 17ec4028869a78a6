"""Signed relations, reducts, listing, maintenance, and what they are compared with."""
