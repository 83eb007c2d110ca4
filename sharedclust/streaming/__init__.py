"""Structured Streaming twins: labelling, windowed counts, mini-batch recalculation."""
