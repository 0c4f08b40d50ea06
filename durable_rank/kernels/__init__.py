"""Early-stopping searches over one slab, as plain Python that grouped maps run on the executors."""
