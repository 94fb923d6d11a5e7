"""Structured Streaming around the methods: windows over events, enrichment, running probe counters."""
