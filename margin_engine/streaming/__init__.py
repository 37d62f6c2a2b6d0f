"""Structured Streaming: scoring, windowed outlier rates, per-user state, reservoirs."""
