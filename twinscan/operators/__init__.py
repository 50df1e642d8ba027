"""Chunking, ingest, scan and attribution passes, baselines, options, measures."""
