"""Transitive closure of large directed graphs held as relations, whole or in fragments with shared borders."""
