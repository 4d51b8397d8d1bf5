"""Bonds, scores and ranks as column functions."""
