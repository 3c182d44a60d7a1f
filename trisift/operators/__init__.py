"""Methods on meshes: search, evaluation, tiling, repair, statistics."""
