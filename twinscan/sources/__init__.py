"""Corpora (files to store) and deduplicated stores."""
