"""Structured Streaming: phases, standing queries, incremental counts."""
