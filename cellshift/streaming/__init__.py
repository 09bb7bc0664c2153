"""Structured Streaming: window cells and gradients between windows."""
