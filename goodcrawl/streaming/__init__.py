"""Structured Streaming forms of the crawl log and the frontier."""
