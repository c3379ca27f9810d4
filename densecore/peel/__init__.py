"""Peeling: distributed rounds, distributed relaxation, and an array kernel per lane."""
