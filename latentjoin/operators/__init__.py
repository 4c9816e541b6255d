"""Operators on interaction tables (user, item, rating) and factor tables (id, f1..fr)."""
