"""Relational building blocks: neighbour joins, watersheds, persistence, components."""
