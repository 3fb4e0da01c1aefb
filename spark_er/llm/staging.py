"""Tables written between the passes of an operator, size-checked broadcasts, and joins on keys of which a few are hot."""

from spark_er.sources.shared import discard, hot_keys, shared_dir, skew_join, small, staged

__all__ = ["discard", "hot_keys", "shared_dir", "skew_join", "small", "staged"]
