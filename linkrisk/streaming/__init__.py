"""Emitters watched as events arrive."""
