"""Stencil filtering of broken polynomial fields over triangle meshes, on Spark."""
