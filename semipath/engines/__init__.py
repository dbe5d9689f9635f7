from . import bfs, closure, counting, eliminate, perchain, relax, settle

__all__ = ["bfs", "closure", "counting", "eliminate", "perchain", "relax", "settle"]
