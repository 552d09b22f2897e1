"""Logical temporal plans: building, choosing repartitioning points, cutting into stages, running."""

from .annotate import Cluster, Stats, annotate
from .live import run_stream
from .repeat import assert_repeatable
from .stages import make_stages, run_stages
from .tplan import Query, parse

__all__ = ["Cluster", "Query", "Stats", "annotate", "assert_repeatable", "make_stages", "parse", "run_stages", "run_stream"]
