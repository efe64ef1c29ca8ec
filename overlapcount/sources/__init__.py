from .packages import ship
from .tables import VIEWS, interval_view, load, sampled, write_index, write_presorted

__all__ = ["VIEWS", "interval_view", "load", "sampled", "ship", "write_index", "write_presorted"]
