"""Keeping an index right under insertions and deletions of edges."""
