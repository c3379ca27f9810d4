"""Core indexes with onion layers: two-way and compact."""
