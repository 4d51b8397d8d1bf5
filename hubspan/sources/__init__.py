"""Readers of tables and edge lists, and the rules that turn them into graphs."""
