"""Readers, writers, staging and the generator of test databases."""
