"""Readers of archives for SQL users, and file sizes."""
