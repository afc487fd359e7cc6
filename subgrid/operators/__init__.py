"""Dense units, subspace selection, clusters, regions, covers and memberships."""
