"""Graphs and graph streams made from tables, files and generators."""
