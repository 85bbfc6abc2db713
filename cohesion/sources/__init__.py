"""Readers and writers of edge lists and tables with declared schemas."""
