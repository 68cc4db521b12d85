"""Structured Streaming: ingest through a frozen tree, and monitors of structural drift."""
