from .endpoints import bucket_of, collapse, explode_points, keyed, order_points, split_points
from .planner import Stats, choose, measure
from .prefix import following, running

__all__ = ["Stats", "bucket_of", "choose", "collapse", "explode_points", "following", "keyed", "measure", "order_points", "running", "split_points"]
