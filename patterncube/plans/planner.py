"""Choices from sizes known before any data is read: bytes of sequences, of lists, and the sampling rate."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import stats
from ..operators import cuboid, postings, sba
from ..operators.synopsis import SynopsisCache
from ..query import IcebergQuery, Requirement
from .metrics import bytes_read
from .store import CORE, IndexStore


@dataclass(frozen=True)
class Costs:
    """Bytes of the sequence table and of the bigram index, and the factor by which joining costs more than reading."""

    sequence_bytes: float
    core_bytes: float
    join_factor: float = 3.0


def choose_exact(costs: Costs, wanted_share: float = 1.0, cached_share: float = 0.0) -> str:
    """scan or lists: lists pay off if much is stored already or few cells are wanted."""
    lists = costs.core_bytes * wanted_share * (1 - cached_share) * costs.join_factor
    return "lists" if lists < costs.sequence_bytes else "scan"


def choose_verify(costs: Costs, candidates: int, bigrams: int) -> str:
    """How to verify so many candidates, of so many bigrams in the index."""
    touched = min(1.0, 2 * candidates / max(1, bigrams))
    return choose_exact(costs, touched)


def open_share(sigma: float, theta: float, x: float) -> float:
    """Half width of the band of counts around sigma that the tests leave open, relative to sigma."""
    return stats.normal_quantile(theta) * ((1 - x) / (sigma * x)) ** 0.5 if x < 1 else 0.0


def query_cost(costs: Costs, req: Requirement, x: float) -> float:
    """Expected bytes of a sampled answer: the synopsis, and verification weighed by what stays open."""
    accurate = stats.least_accurate_hits(min(x, 1.0), req.epsilon, req.alpha) / (req.count_sigma * x)
    left = min(1.0, open_share(req.count_sigma, req.theta, x) + max(0.0, accurate - 1))
    return costs.sequence_bytes * x + left * min(costs.sequence_bytes, costs.core_bytes * costs.join_factor)


def auto_rate(costs: Costs, req: Requirement, rates: tuple[float, ...] = tuple(2.0**-k for k in range(16))) -> float:
    """The rate of least expected cost (an extension)."""
    return min(rates, key=lambda x: query_cost(costs, req, x))


def costs_of(seqs: DataFrame, store: IndexStore | None) -> Costs:
    """From the files that the sequences are read from and the store's manifest; no job."""
    core = store.manifest[CORE.canonical().key()]["bytes"] if store is not None and CORE.canonical().key() in store.manifest else float("inf")
    return Costs(float(bytes_read(seqs)), float(core))


def resolve_rate(rate: float | str, req: Requirement, costs: Costs) -> float:
    """A number as it is; ``required``: the smallest rate that meets the requirement; ``auto``: the one of least expected cost."""
    if rate == "required":
        return stats.required_rate(req.count_sigma, req.theta, req.epsilon, req.alpha)
    return auto_rate(costs, req) if rate == "auto" else float(rate)


def answer(seqs: DataFrame, q: IcebergQuery, rate: float | str = "required", store: IndexStore | None = None, lists: SynopsisCache | None = None) -> DataFrame:
    """The icebergs of a query by its strategy; every aggregate is computed or refused, never replaced.

    ``auto`` samples if a rate below one half meets the requirement, and scans or joins
    lists if not. With a store, cells that a sample leaves open are verified by lists,
    unless their partitions hold more than a scan costs.
    """
    t, req, costs = q.template, q.requirement, costs_of(seqs, store)
    strategy = q.strategy
    if strategy == "auto":
        exact = choose_exact(costs) if store is not None else "scan"
        strategy = "synopsis" if q.agg == "count" and resolve_rate(rate, req, costs) < 0.5 else exact
    if strategy == "scan":
        return cuboid.iceberg_exact(seqs, t, req.sigma, q.agg)
    if strategy == "lists":
        post = store.fetch(t) if store is not None else postings.index_by_joins(postings.postings_by_scan(seqs, CORE), t)
        return postings.cuboid_from_postings(post, t, q.agg, None if q.agg == "count" else seqs).where(F.col("value") >= req.sigma)
    x = resolve_rate(rate, req, costs)
    if strategy == "progressive":
        return sba.iceberg_progressive(seqs, t, req, tuple(sorted({x / 2, x})), core=store)
    if q.agg != "count":
        return sba.iceberg_measure(seqs, t, req, x, q.agg)
    return sba.iceberg_synopsis(seqs, t, req, x, core=store, verify_with=None if store is None else cheaper(costs), lists=lists)


def few_cells(limit: int = 200):
    """A rule that joins lists for few open cells and scans for more; for packed lists, whose cost grows with the cells."""
    return lambda store, open_, t, n: "lists" if n <= limit else "scan"


def cheaper(costs: Costs):
    """A rule that says scan or lists once the open cells are known, by the bytes of the partitions that hold their bigrams."""

    def rule(store: IndexStore, open_: DataFrame, t, n: int) -> str:
        return "lists" if store.bytes_of(t, open_) * costs.join_factor < costs.sequence_bytes else "scan"

    return rule
