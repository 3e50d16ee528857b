"""Readers: fixed-schema tables and assembly listings."""
