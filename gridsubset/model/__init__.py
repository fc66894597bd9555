"""Grids: named axes, coordinates and variables over row-major positions."""
