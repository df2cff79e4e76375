"""Table readers, writers and scratch tables."""
