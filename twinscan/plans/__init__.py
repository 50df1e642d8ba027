"""Whole searches, the driver queries and their SQL."""
