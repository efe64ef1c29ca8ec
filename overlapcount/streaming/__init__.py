from .sweeps import GlobalSweep, count_overlaps_stream, deduplicated, event_stream, keyed_sweep, naive_matches, running_top_k, sessions, sliding_starts, tumbling_starts

__all__ = ["GlobalSweep", "count_overlaps_stream", "deduplicated", "event_stream", "keyed_sweep", "naive_matches", "running_top_k", "sessions", "sliding_starts", "tumbling_starts"]
