"""Evidence sets: each distinct combination of satisfied predicates with its ordered pairs."""

from .codes import count_evidence, evidence_profile, evidence_ratio, expand, merge_evidence, mirror_code, multiplicity, project, state_code
from .corrections import all_fixes, corrections, fix_count, fix_mask, fix_words, mask_evidence, presumed_evidence, reconstruct, state_corrections
from .ahead import Tile, ahead, collapse, distinct_codes, over_tiles, without_pairs
from .bits import Sliced
from .counted import countable, counted
from .grouped import Grouped, grouped
from .parted import parted
from .plans import append, collapsed, dense, naive, sampled, sparse, tiled, tiles

__all__ = [
    "Grouped", "Sliced", "Tile", "ahead", "all_fixes", "append", "collapse", "collapsed", "corrections", "count_evidence", "countable", "counted", "dense", "distinct_codes", "evidence_profile", "evidence_ratio", "expand", "fix_count", "fix_mask", "fix_words", "grouped", "mask_evidence", "merge_evidence",
    "mirror_code", "multiplicity", "naive", "over_tiles", "parted", "presumed_evidence", "project", "reconstruct", "sampled", "sparse", "state_code", "state_corrections", "tiled", "tiles", "without_pairs",
]
