"""Readers, writers and the uncertain datasets built from the given tables."""
