"""Graphs derived from ordinary tables, and readers and writers of graphs."""
