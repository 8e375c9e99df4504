"""Sequences from event rows: row form and array form.

Row form:   sid, pos (from 1, in total order), sym, measure
Array form: sid, u (sampling hash), syms (array), measure
A null symbol keeps its position and matches nothing.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.columns import unit_hash


@dataclass(frozen=True)
class SequenceSpec:
    """How rows make sequences: id, a total order, the symbol, and the measure's column."""

    sid: str
    order_by: tuple[str, ...]
    symbol: str
    measure: str | None = None
    where: str | None = None

    def _chosen(self, events: DataFrame) -> DataFrame:
        missing = [c for c in (self.sid, *self.order_by, self.symbol, *([self.measure] if self.measure else [])) if c not in events.columns]
        if missing:
            raise ValueError(f"columns not found: {missing}")
        return events.where(self.where) if self.where else events

    def to_rows(self, events: DataFrame) -> DataFrame:
        """One row per event; one shuffle by sid with a sort inside."""
        w = Window.partitionBy(self.sid).orderBy(*self.order_by)
        m = F.col(self.measure) if self.measure else F.lit(1)
        return self._chosen(events).select(F.col(self.sid).alias("sid"), F.row_number().over(w).alias("pos"), F.col(self.symbol).alias("sym"), m.alias("measure"))

    def to_arrays(self, events: DataFrame, seed: int = 42, hash_kind: str = "xxhash64") -> DataFrame:
        """One row per sequence; one shuffle, the order made by sorting inside the row. Null symbols keep their place."""
        one = F.struct(*[F.col(c) for c in self.order_by], F.struct(F.col(self.symbol).alias("s")).alias("_sym"))
        total = F.sum(F.col(self.measure)) if self.measure else F.lit(1)
        out = self._chosen(events).groupBy(F.col(self.sid).alias("sid")).agg(F.array_sort(F.collect_list(one)).alias("_e"), total.alias("measure"))
        return out.select("sid", unit_hash(F.col("sid"), seed, hash_kind).alias("u"), F.transform("_e", lambda e: e["_sym"]["s"]).alias("syms"), "measure")


def from_array(df: DataFrame, sid: str, syms: Column, measure: Column | None = None, seed: int = 42, hash_kind: str = "xxhash64") -> DataFrame:
    """Array form of rows that hold whole sequences already (texts, pages): no shuffle."""
    return df.select(F.col(sid).alias("sid"), unit_hash(F.col(sid), seed, hash_kind).alias("u"), syms.alias("syms"), (F.lit(1) if measure is None else measure).alias("measure"))


def arrays_to_rows(seqs: DataFrame) -> DataFrame:
    return seqs.select("sid", F.posexplode("syms").alias("p", "sym"), "measure").select("sid", (F.col("p") + 1).alias("pos"), "sym", "measure")


def chunked(seqs: DataFrame, template_length: int, block: int = 65_536) -> DataFrame:
    """Very long sequences as several rows that overlap by template_length - 1; patterns must then be made distinct by sid."""
    step = block - template_length + 1
    n = F.size("syms")
    starts = F.when(n <= block, F.array(F.lit(0))).otherwise(F.sequence(F.lit(0), F.greatest(n - template_length, F.lit(0)), F.lit(step)))
    return seqs.select("sid", "u", "syms", "measure", F.explode(starts).alias("at")).select("sid", "u", F.slice("syms", F.col("at") + 1, F.lit(block)).alias("syms"), "measure")


def dealt(seqs: DataFrame, length: int, seed: int = 42, hash_kind: str = "xxhash64") -> DataFrame:
    """All events of each sequence as sequences of their own of ``length`` events in a row, the last with what is left; ids are ``sid/number``."""
    cut = seqs.where(F.size("syms") > 0).select("sid", "syms", "measure", F.explode(F.sequence(F.lit(0), F.floor((F.size("syms") - 1) / length).cast("int"))).alias("at"))
    sid = F.concat_ws("/", F.col("sid").cast("string"), F.col("at").cast("string"))
    return cut.select(sid.alias("sid"), unit_hash(sid, seed, hash_kind).alias("u"), F.slice("syms", F.col("at") * length + 1, F.lit(length)).alias("syms"), "measure")


def dictionary(values: DataFrame, column: str) -> DataFrame:
    """(sym, code): codes from 0 in order of the values. The domain, not the data, must fit one sort."""
    ranks = Window.orderBy("sym")
    return values.select(F.col(column).alias("sym")).where(F.col(column).isNotNull()).distinct().select("sym", (F.dense_rank().over(ranks) - 1).cast("int").alias("code"))


def encode(rows: DataFrame, codes: DataFrame, broadcast_rows: int = 1_000_000) -> DataFrame:
    """Row form with symbols replaced by codes; the dictionary is broadcast only while it is small."""
    small = codes.limit(broadcast_rows + 1).count() <= broadcast_rows
    return rows.join(F.broadcast(codes) if small else codes, "sym", "left").select("sid", "pos", F.col("code").alias("sym"), "measure")


def profile(seqs: DataFrame) -> DataFrame:
    """N, mean length and domain size of a sequence set in array form (empty ones are not counted)."""
    held = seqs.where(F.size("syms") > 0)
    sizes = held.agg(F.count("*").alias("n"), F.sum(F.size("syms")).alias("events"))
    domain = held.select(F.explode("syms").alias("s")).agg(F.countDistinct("s").alias("m"))
    return sizes.crossJoin(domain).select("n", "events", (F.col("events") / F.col("n")).alias("mean_length"), "m")
