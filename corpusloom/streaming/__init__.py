"""Structured Streaming forms of the methods, and their batch twins."""
