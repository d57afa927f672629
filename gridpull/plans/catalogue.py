"""All queries of the clustering engine. Importing this module registers them."""

from gridpull.plans import q_clusters, q_points, q_relational, q_shrink, q_streaming  # noqa: F401
from gridpull.plans.registry import QUERIES, SQL

__all__ = ["QUERIES", "SQL"]
