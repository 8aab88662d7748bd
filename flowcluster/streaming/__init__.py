"""Structured Streaming sources of links and online assignment."""
