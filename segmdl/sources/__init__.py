"""Readers and writers of corpora, and their preparation as sequences."""
