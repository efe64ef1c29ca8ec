from .intervals import IntervalSpec, clip, contains, duration, meets, normalise, overlaps, parse

__all__ = ["IntervalSpec", "clip", "contains", "duration", "meets", "normalise", "overlaps", "parse"]
