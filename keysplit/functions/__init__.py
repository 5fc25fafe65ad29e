"""Key terms, their algebra, and the hash split."""
