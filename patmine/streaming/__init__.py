"""Graphs that grow: windows of arcs, running supports and warm restarts."""
