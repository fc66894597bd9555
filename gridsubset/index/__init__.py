"""Bitmap indices: binning, building, levels, encodings, probing and combining."""
