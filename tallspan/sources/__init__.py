"""Matrices from tables, text, JSON and files, and stores for matrices and results."""
