"""Pattern queries over labelled triple graphs, answered structure first."""

from .operators.index_graph import ShapeIndex
from .plans.engine import ShapeEngine
from .plans.query import PatternQuery, parse_bgp, parse_pattern
from .plans.scope import LabelScope

__all__ = ["LabelScope", "PatternQuery", "ShapeEngine", "ShapeIndex", "parse_bgp", "parse_pattern"]
