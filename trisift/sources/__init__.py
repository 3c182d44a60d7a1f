"""Meshes, grid points, fields and samples from tables and files; sinks for solutions."""
