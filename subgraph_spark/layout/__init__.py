"""Layouts of relations: trie, encoded trie, hash table, compact blocks."""
