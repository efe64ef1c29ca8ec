from .pairs import GuardError
from .rank import overlap_anti, overlap_semi, select, top_k, top_k_heap, top_k_per_group

__all__ = ["GuardError", "overlap_anti", "overlap_semi", "select", "top_k", "top_k_heap", "top_k_per_group"]
