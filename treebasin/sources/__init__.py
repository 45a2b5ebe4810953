"""Readers and writers of point clouds and inventories, and the views over the given tables."""
