"""Graphs from ordinary tables, and edge lists in files and sealed segments."""
