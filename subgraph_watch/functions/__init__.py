"""Expressions shared by Spark and other SQL engines."""
