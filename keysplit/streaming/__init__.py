"""Streaming: built-in state, epoch-closed batches and per-host state."""
