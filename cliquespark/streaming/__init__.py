"""Graphs of event streams and incumbents of edge streams."""
