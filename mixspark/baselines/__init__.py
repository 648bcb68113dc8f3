"""Baselines: what the mixture engine is compared with."""

from .background import agglomerate, cf_summaries, density_regions, grid_subspace, hyperplane_grid, medoid_search, projected
from .mixtures import compressed_em, local_em, mllib_gmm, mllib_kmeans, sample_only

__all__ = ["agglomerate", "cf_summaries", "compressed_em", "density_regions", "grid_subspace", "hyperplane_grid", "local_em", "medoid_search", "mllib_gmm", "mllib_kmeans", "projected", "sample_only"]
