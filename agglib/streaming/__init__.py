"""Structured Streaming: appended rows, mergeable windows, stateful chunks."""
