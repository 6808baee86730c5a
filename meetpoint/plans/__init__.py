"""Layouts, blocks, the wave driver and the choice of a method."""
