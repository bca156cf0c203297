"""Archiving of streams with a tuned model, and streaming measures."""
