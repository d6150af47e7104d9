"""Sharding by a k-d tree: cells are split at weighted medians along their widest metadata dimension.

DataFrame operations only. What comes to the driver is one row a cell and pass.
"""

from __future__ import annotations

import json
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from wordmine.functions.runtime import cut, discard, written

#: Bins of a histogram pass, and the share of a cell's bytes below which a bin is fine enough to be cut at its border.
BINS, FINE = 4096, 0.0005
#: Share of a cell's bytes up to which a group of equal texts is not cut, and the bits of the tie key that tell its rows apart.
GROUP, GROUP_BITS = 0.02, 30
TIE_BITS = 62
#: Levels after which rows are written with the cells that they have come to.
WRITE_LEVELS = 5


def size_of(text: str = "text") -> Column:
    """UTF-8 bytes of a text (none if null) plus one."""
    return F.coalesce(F.octet_length(F.col(text)), F.lit(0)).cast("long") + 1


def text_crc(text: str = "text") -> Column:
    return F.crc32(F.coalesce(F.col(text), F.lit("")).cast("binary"))


def tie_key(text: str, doc_id: str) -> Column:
    """Orders rows that a dimension doesn't tell apart: equal texts stand together, then ids in a scattered order."""
    return F.shiftleft(text_crc(text), 30) + F.xxhash64(F.col(doc_id), F.lit(7)).bitwiseAND(F.lit((1 << 30) - 1))


def wide_of(text: str = "text") -> Column:
    """Bytes of a text beyond one a character."""
    return F.coalesce(F.octet_length(F.col(text)) - F.length(F.col(text)), F.lit(0)).cast("long")


def code(column: str) -> Column:
    """A 24-bit code of a categorical dimension; null is 0."""
    return F.coalesce(F.shiftright(F.crc32(F.col(column).cast("string").cast("binary")), 8), F.lit(0)).cast("long")


@dataclass
class Cell:
    """A cell of the tree: ``shards`` of the result from ``first`` on are below it, ``left`` of them on its lower side.

    A row goes to the higher side if its value of dimension ``dim`` is over ``value``, or equal and its tie key ``tie`` or over.
    """

    shards: int
    first: int
    dim: int = 0
    value: int = 0
    tie: int = 0

    @property
    def left(self) -> int:
        return self.shards // 2


@dataclass
class _Search:
    """Narrows the place where the bytes below reach ``goal``: first along the dimension, then along the ties of one value."""

    cell: Cell
    total: int
    goal: float
    lo: int
    hi: int
    below: int = 0
    on_ties: bool = False
    done: bool = field(default=False)

    def width(self) -> int:
        return max(1, -(-(self.hi - self.lo + 1) // BINS))

    def take(self, b: int, here: int, before: int) -> None:
        """Goes on in bin ``b``, in which the goal is reached: its bytes, and those of the bins before it."""
        width, start = self.width(), self.lo + b * self.width()
        self.below += before
        coarse = GROUP if self.on_ties and width <= 1 << GROUP_BITS + 8 else FINE
        if width > 1 and here > coarse * self.total:
            self.lo, self.hi = start, min(self.hi, start + width - 1)
        elif width == 1 and not self.on_ties and here > FINE * self.total:
            self.cell.value, self.on_ties = start, True
            self.lo, self.hi = 0, (1 << TIE_BITS) - 1
        else:
            border = start + width if 2 * (self.goal - self.below) > here else start
            if self.on_ties:
                self.cell.tie = border
            else:
                self.cell.value = border
            self.done = True


def _table(rows: DataFrame, values: list[tuple], fields: str) -> DataFrame:
    """A small table of whole numbers and the like from a literal, read by the JVM."""
    names = [f.split()[0] for f in fields.split(", ")]
    literal = json.dumps([dict(zip(names, v, strict=True)) for v in values])
    schema = f"array<struct<{fields.replace(', ', ',').replace(' ', ':')}>>"
    return rows.sparkSession.range(1).select(F.inline(F.from_json(F.lit(literal), schema)))


def _of(names: list[str], which: str) -> Column:
    """The dimension that a row's cell looks at."""
    return reduce(lambda rest, i: F.when(F.col(which) == i, F.col(f"`{names[i]}`")).otherwise(rest), range(len(names)), F.lit(None).cast("long"))


def descend(rows: DataFrame, cells: list[Cell], names: list[str]) -> DataFrame:
    """``rows(node, tie, <names>, ...)`` one level further down; a node is named by its first shard.

    The cells of a level, at most one a shard, are joined by broadcast.
    """
    table = _table(rows, [(c.first, c.dim, c.value, c.tie, c.left) for c in cells], "c_first bigint, c_dim int, c_value bigint, c_tie bigint, c_left bigint")
    value = _of(names, "c_dim")
    high = (value > F.col("c_value")) | ((value == F.col("c_value")) & (F.col("tie") >= F.col("c_tie")))
    joined = rows.join(F.broadcast(table), F.col("node") == F.col("c_first"), "left")
    return joined.withColumn("node", F.col("node") + F.when(high, F.col("c_left")).otherwise(0)).drop("c_first", "c_dim", "c_value", "c_tie", "c_left")


def place(rows: DataFrame, levels: list[list[Cell]], names: list[str]) -> DataFrame:
    """``rows(tie, <names>, ...)`` with their ``node``, which at the leaves is the shard."""
    return reduce(lambda found, cells: descend(found, cells, names), levels, rows.withColumn("node", F.lit(0).cast("long")))


def _crossings(placed: DataFrame, searches: list[_Search], names: list[str]) -> dict[int, tuple[int, int, int]]:
    """By node, the bin in which a search reaches its goal: its number, its bytes and those before. A row a node comes to the driver."""
    rows = [(s.cell.first, s.cell.dim, s.on_ties, s.cell.value, s.lo, s.hi, s.width(), float(s.goal - s.below)) for s in searches]
    table = _table(placed, rows, "s_first bigint, s_dim int, s_ties boolean, s_value bigint, s_lo bigint, s_hi bigint, s_width bigint, s_goal double")
    own = _of(names, "s_dim")
    at = F.when(F.col("s_ties"), F.col("tie")).otherwise(own)
    inside = placed.join(F.broadcast(table), F.col("node") == F.col("s_first")).withColumn("at", at).where(F.col("at").between(F.col("s_lo"), F.col("s_hi")) & (~F.col("s_ties") | (own == F.col("s_value"))))
    bins = inside.groupBy("node", F.expr("(at - s_lo) div s_width").alias("bin")).agg(F.sum("size").alias("w"), F.max("s_goal").alias("goal"))
    upto = bins.withColumn("before", F.sum("w").over(Window.partitionBy("node").orderBy("bin")) - F.col("w"))
    found = upto.where(F.col("before") < F.col("goal")).groupBy("node").agg(F.max(F.struct("bin", "w", "before")).alias("m"))
    return {r.node: (r.m.bin, r.m.w, r.m.before) for r in found.collect()}


def build(meta: DataFrame, names: list[str], shards: int) -> list[list[Cell]]:
    """The tree over ``meta(size, tie, <names>)``, level by level: each cell's shards are halved and its bytes split in that proportion.

    The widest dimension is the one whose values span most of their range over the whole table. A level takes a few
    passes over the narrow table, each one histogram for all its cells; the driver gets a row a cell.
    """
    whole = meta.agg(*[F.min(n).alias(f"lo{i}") for i, n in enumerate(names)], *[F.max(n).alias(f"hi{i}") for i, n in enumerate(names)]).first()
    placed, levels, level = meta.withColumn("node", F.lit(0).cast("long")), [], [Cell(shards, 0)]
    kept = None
    while level := [c for c in level if c.shards > 1]:
        stats = {r.node: r for r in placed.groupBy("node").agg(F.sum("size").alias("total"), *[f(n).alias(f"{k}{i}") for i, n in enumerate(names) for k, f in (("lo", F.min), ("hi", F.max))]).collect()}
        searches = {}
        for c in level:
            r = stats.get(c.first)
            if r is not None:
                spans = [(r[f"hi{i}"] - r[f"lo{i}"]) / max(1, whole[f"hi{i}"] - whole[f"lo{i}"]) for i in range(len(names))]
                c.dim = max(range(len(names)), key=lambda i: spans[i])
                searches[c.first] = _Search(c, r.total, r.total * c.left / c.shards, r[f"lo{c.dim}"], r[f"hi{c.dim}"])
        while searches:
            found = _crossings(placed, list(searches.values()), names)
            for k, s in searches.items():
                s.take(*found[k])
            searches = {k: s for k, s in searches.items() if not s.done}
        levels.append(level)
        placed = descend(placed, level, names)
        if len(levels) % WRITE_LEVELS == 0:
            last, kept = kept, written(placed, "cells")
            placed = kept
            if last is not None:
                discard(last)
        level = [x for c in level for x in (Cell(c.left, c.first), Cell(c.shards - c.left, c.first + c.left))]
    return levels


def _dimensions(docs: DataFrame, dims: dict[str, Column] | None) -> dict[str, Column]:
    if dims is not None:
        return dims
    found = {"dim_lang": code("lang")} if "lang" in docs.columns else {}
    return found | {"dim_size": F.col("size"), "dim_wide": F.col("wide")}


def assign(docs: DataFrame, shards: int | None = None, target_bytes: int | None = None, dims: dict[str, Column] | None = None, rows_per_run: int = 4096) -> DataFrame:
    """``(doc_id, size, text_crc32, law, shard, slot, grown_shard)``: one row per row of ``docs(doc_id, text, ...)``.

    Law ``bytes``: shards get near-equal bytes. Either ``shards`` is given, or cells are split until each has at most
    ``target_bytes`` on average. Dimensions are language, size and non-ASCII bytes, or ``dims`` over the columns of
    ``docs``; those here are the same for equal texts of one language. Rows that no dimension tells apart are split between texts, equal texts staying
    together unless a cut falls among them (at most one group a cut). Rows equal in every respect can't be told apart
    and share a shard. Slots number a shard's rows from 0 without gaps, in runs of about ``rows_per_run`` rows that are
    numbered apart and shifted by the sizes of the runs before. Null texts count as empty; null metadata is a value of
    its own; an empty table gives an empty result.
    """
    base = docs.select(F.col("doc_id"), size_of().alias("size"), text_crc().alias("text_crc32"), tie_key("text", "doc_id").alias("tie"), wide_of().alias("wide"), *[F.col(c) for c in docs.columns if c == "lang" or (dims is not None and c not in ("doc_id", "text", "size", "text_crc32", "tie", "wide"))])
    wanted = _dimensions(base, dims)
    meta = cut(base.select("doc_id", "size", "text_crc32", "tie", *[F.coalesce(c, F.lit(0)).cast("long").alias(n) for n, c in wanted.items()]))
    rows, total = meta.agg(F.count("*"), F.coalesce(F.sum("size"), F.lit(0))).first()
    shards = shards or max(1, -(-total // target_bytes))
    names = list(wanted)
    runs = max(1, rows // shards // rows_per_run)
    placed = place(meta, build(meta, names, shards), names).select("doc_id", "size", "text_crc32", F.col("node").cast("int").alias("shard"), F.pmod(F.xxhash64("doc_id", "text_crc32"), F.lit(runs)).alias("run"))
    sizes = placed.groupBy("shard", "run").agg(F.count("*").alias("n"))
    before = sizes.select(F.col("shard").alias("s"), F.col("run").alias("r"), (F.sum("n").over(Window.partitionBy("shard").orderBy("run")) - F.col("n")).alias("shift"))
    numbered = placed.withColumn("k", F.row_number().over(Window.partitionBy("shard", "run").orderBy("doc_id", "text_crc32", "size")))
    joined = numbered.join(before, (F.col("shard") == F.col("s")) & (F.col("run") == F.col("r")))
    return joined.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("shift") + F.col("k") - 1).alias("slot"), F.lit(None).cast("int").alias("grown_shard"))


def write_shards(docs: DataFrame, path: str, shards: int | None = None, target_bytes: int | None = None) -> None:
    """Writes all columns of ``docs`` as Parquet under ``path/shard=N``: rows find their shard by broadcast joins, so they aren't shuffled.

    A column ``shard`` of ``docs`` gives way to the new one.
    """
    wanted = {"dim_lang": code("lang")} if "lang" in docs.columns else {}
    wanted |= {"dim_size": size_of(), "dim_wide": wide_of()}
    at = {n: f"kd_{n}" for n in ("size", "tie", *wanted)}
    columns = {at["size"]: size_of(), at["tie"]: tie_key("text", "doc_id")} | {at[n]: c for n, c in wanted.items()}
    meta = cut(docs.select(*[c.alias(n) for n, c in columns.items()]).withColumnsRenamed({at["size"]: "size", at["tie"]: "tie"}))
    total = meta.agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0]
    names = [at[n] for n in wanted]
    levels = build(meta, names, shards or max(1, -(-total // target_bytes)))
    rows = docs.select(F.struct(*[c for c in docs.columns if c != "shard"]).alias("row"), columns[at["tie"]].alias("tie"), *[columns[n].alias(n) for n in names])
    place(rows, levels, names).select("row.*", F.col("node").cast("int").alias("shard")).write.partitionBy("shard").parquet(path)
