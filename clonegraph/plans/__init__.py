"""Choices made before a plan is built, and tables between plans."""
