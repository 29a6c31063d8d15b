"""Schemas of the graph tables and the parameter objects."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame

ATTRIBUTES = ("name", "type", "data")


# column lists, as createDataFrame() takes them
MODELS = "project_id string, project_name string, source string"
SEGMENTS = "project_id string, segment_id string, segment_name string"
VERTICES = "project_id string, segment_id string, vertex_id string, name string, type string, data string"
EDGES = "project_id string, src string, dst string, etype string, is_link boolean"
METAMODEL = "type string, parent string, depth int, path array<string>"
QUERIES = "query_id int, qv int, name string, type string, data string"
QEDGES = "query_id int, src_qv int, dst_qv int, etype string, is_link boolean"
JUDGED = "query_id int, segment_id string, judge int, score int"


@dataclass(frozen=True)
class ModelGraph:
    """A repository as tables: one graph for each project."""

    models: DataFrame
    segments: DataFrame
    vertices: DataFrame
    edges: DataFrame


@dataclass(frozen=True)
class MdsParams:
    """Knobs of the sampled spring layout; the paper prints no values, these are ours."""

    dims: int = 3
    iters: int = 100
    near: int = 5
    random: int = 10
    step: float = 0.5
    damping: float = 0.5
    tol: float = 1e-3
    seed: int = 42
    landmarks: int = 500


@dataclass(frozen=True)
class SearchParams:
    """Radius of each attribute, verification and expansion options of one search."""

    radius: dict = field(default_factory=lambda: {"name": 0.4, "type": 0.4, "data": 0.4})
    verify: str = "any"  # any, retrieved, all
    norm: str = "max"
    slack: float | None = None  # of every radius in the layout; None takes what the index was calibrated to
    reuse: bool = True
    update: str = "replace"  # replace, keep
    order: str = "given"  # given, fewest
    rule: str = "pairwise"  # pairwise, all, suffix, none
    hops: int = 2
    reading: str = "both"  # both, chain
    injective: bool = True
    cap: int | None = None
    max_patterns: float | None = None
    rank_weights: dict | None = None  # of the attributes' distances in ranking; 1 for all by default
    costs: str = "graded"  # graded, count, structural
    directed: bool = True
    normalise: bool = False
    k: int = 150
    dedupe: bool = True


#: The four threshold settings (name, type, data) that the experiments compare.
SETTINGS = ((0.4, 0.4, 0.2), (0.4, 0.4, 0.4), (0.6, 0.4, 0.2), (0.6, 0.4, 0.4))
