"""Numbers and columns: kernels, quadrature, polynomial bases, clipping, integration."""
