"""Structured Streaming: arriving files into the index, detector frames, windows, and online training."""
