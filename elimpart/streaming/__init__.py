"""Structured Streaming: incremental trees, edge windows, stateful greedy placement."""
