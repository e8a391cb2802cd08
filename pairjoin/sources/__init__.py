"""Readers, writers and point views over tables."""
