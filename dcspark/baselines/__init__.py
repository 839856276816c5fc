"""The methods that the proposed one is compared with, as plans of the same engine."""

from .competitors import all_predicate_index, pairwise_scan
from .inversion import enumerate_covers, invert
from .refine import Refined, sample_and_refine, sample_pairs

__all__ = ["Refined", "all_predicate_index", "enumerate_covers", "invert", "pairwise_scan", "sample_and_refine", "sample_pairs"]
