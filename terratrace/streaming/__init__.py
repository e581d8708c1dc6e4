"""Structured Streaming around the queries."""
