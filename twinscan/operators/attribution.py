"""The attribution pass: from records and recipes to ``matches``, without the data.

Recipes are joined once with the records of their own chunk and once with the
prefixes of the chunk before.  What a row can give is its exact hits and what a
suffix completes: a seam, where it meets a regular record of chunk i - 1, or an
edge, where either half is a record of the edge store.  A (chunk, keyword) is in
chunk_hits or in edge_hits, never in both, so no anti join is needed.

Records that were counted and are few are broadcast, edge records among them, and
everything is one pass over the recipes.  Others are shuffled by fingerprint; rows
with hits are then written out once, and the edge store is asked for the few
whose partial of at least ``n - tiny`` bytes lacks what only it can have.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.dictionary import Dictionary
from ..functions.seams import SEAM_OFFSETS, Cells, as_table, prefix_chain, seam_rows, seam_size
from ..plans.lineage import materialise
from ..sources.store import DedupStore
from .scan import Records

#: Attempted edges that are broadcast to the edge store; more are shuffled.
ATTEMPTS = 200_000
COLUMNS = ["backup_id", "file_id", "kw_id", "offset", "via"]
FILE = ["backup_id", "file_id"]


def select_recipes(store: DedupStore, where: Column | str | None = None, labels: DataFrame | None = None) -> DataFrame:
    """Recipes of the files that ``where`` (on ``files``) admits and ``labels(file_id)`` names."""
    return _of_files(store, store.recipes, where, labels)


def select_inline(store: DedupStore, where: Column | str | None = None, labels: DataFrame | None = None) -> DataFrame:
    """The same files of a store whose chunks are inline."""
    return _of_files(store, store.inline, where, labels)


def _of_files(store: DedupStore, rows: DataFrame, where: Column | str | None, labels: DataFrame | None) -> DataFrame:
    if where is None and labels is None:
        return rows
    files = store.files if where is None else store.files.where(where)
    if labels is not None:
        files = files.join(labels.select("file_id"), "file_id", "left_semi")
    return rows.join(files.select(*FILE), FILE, "left_semi")


def _matches(df: DataFrame, offset: Column, via: Column | str) -> DataFrame:
    via = F.lit(via) if isinstance(via, str) else via
    return df.select(*FILE, "kw_id", offset.cast("long").alias("offset"), via.alias("via"))


def with_hits(recipes: DataFrame, records: Records) -> DataFrame:
    return recipes.join(records.side(records.chunk_hits), "fp")


def regular_records(records: Records, lists: str = "inline") -> DataFrame:
    """``(fp, kw_id, n, lpre, lsuf, offs)``; ``separate`` puts the offsets together from the location lists."""
    if lists not in ("inline", "separate"):
        raise ValueError("lists is inline or separate")
    if lists == "inline" and records.raw is not None:
        return records.raw.where("not edge").drop("edge")
    rows = records.chunk_hits.join(records.side(records.hit_lists), ["fp", "kw_id"], "left")
    offs = F.when(F.col("n_exact") > 1, F.col("offs")).when(F.col("n_exact") == 1, F.array("first_off")).otherwise(F.array().cast("array<int>"))
    return rows.select("fp", "kw_id", "n", "lpre", "lsuf", offs.alias("offs"))


def exact(recipes: DataFrame, records: Records, lists: str = "inline") -> DataFrame:
    own = regular_records(records, lists).where(F.size("offs") > 0).select("fp", "kw_id", "offs")
    rows = recipes.select(*FILE, "start", "fp").join(records.side(own), "fp")
    return _matches(rows.withColumn("o", F.explode("offs")), F.col("start") + F.col("o"), "exact")


def with_cells(pairs: DataFrame, dictionary: Dictionary) -> DataFrame:
    """``pairs(..., kw_id, lpre, lsuf, offs)`` with the offsets of the seam cells where ``offs`` is null.

    The table of all cells is broadcast if it holds few offsets, which are counted
    before it is made; otherwise each cell that is asked for is computed.
    """
    if seam_size(dictionary) <= SEAM_OFFSETS:
        table = as_table(pairs.sparkSession, seam_rows(dictionary)).withColumnRenamed("offs", "cell")
        found = pairs.join(F.broadcast(table), ["kw_id", "lpre", "lsuf"], "left")
        return found.withColumn("offs", F.coalesce("offs", "cell")).drop("cell")

    def fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells = Cells(dictionary.keywords)
        for b in batches:
            for s in range(0, b.num_rows, 4096):
                part = b.slice(s, 4096)
                kw, i, j, offs = (part.column(c).to_pylist() for c in ("kw_id", "lpre", "lsuf", "offs"))
                made = [cells.get(*cell) if o is None else o for *cell, o in zip(kw, i, j, offs)]
                at = part.schema.get_field_index("offs")
                yield part.set_column(at, part.schema.field(at), pa.array(made, pa.list_(pa.int32())))

    return pairs.mapInArrow(fill, pairs.schema)


def _found(pairs: DataFrame, dictionary: Dictionary) -> DataFrame:
    """Matches of ``pairs(backup_id, file_id, kw_id, base, lpre, lsuf, offs, via)``."""
    return _matches(with_cells(pairs, dictionary).withColumn("o", F.explode("offs")), F.col("base") + F.col("o"), F.col("via"))


def seam_attempts(hits: DataFrame, records: Records) -> DataFrame:
    """Adjacent (prefix, suffix) pairs of regular records: ``(backup_id, file_id, kw_id, base, lpre, lsuf)``."""
    now = hits.where("lsuf > 0 and prev_fp is not null").select(*FILE, "start", "kw_id", "lsuf", F.col("prev_fp").alias("fp"))
    before = records.chunk_hits.where("lpre > 0").select("fp", "kw_id", "lpre")
    return now.join(records.side(before), ["fp", "kw_id"]).withColumn("base", F.col("start") - F.col("lpre"))


def _pairs(df: DataFrame, via: str) -> DataFrame:
    return df.select(*FILE, "kw_id", "base", "lpre", "lsuf", F.lit(None).cast("array<int>").alias("offs"), F.lit(via).alias("via"))


def seams_by_window(hits: DataFrame) -> DataFrame:
    """The same pairs from the hit rows alone: neighbours in a window, if consecutive."""
    own = W.partitionBy("backup_id", "file_id", "kw_id").orderBy("seq")
    rows = hits.withColumn("before", F.lag("seq").over(own)).withColumn("p", F.lag("lpre").over(own))
    rows = rows.where("before = seq - 1 and p > 0 and lsuf > 0")
    return rows.select(*FILE, "kw_id", (F.col("start") - F.col("p")).alias("base"), F.col("p").alias("lpre"), "lsuf")


def seams_by_pairs(recipes: DataFrame, records: Records, dictionary: Dictionary) -> DataFrame:
    """Each distinct pair of neighbours is evaluated once, then joined back to the recipes."""
    pairs = recipes.where("prev_fp is not null").select("prev_fp", "fp").distinct()
    now = pairs.join(records.side(records.chunk_hits.where("lsuf > 0").select("fp", "kw_id", "lsuf")), "fp")
    before = records.chunk_hits.where("lpre > 0").select(F.col("fp").alias("prev_fp"), "kw_id", "lpre")
    found = now.join(records.side(before), ["prev_fp", "kw_id"]).withColumn("offs", F.lit(None).cast("array<int>"))
    found = with_cells(found, dictionary).select("prev_fp", "fp", "kw_id", "lpre", F.explode("offs").alias("o"))
    rows = recipes.select(*FILE, "start", "prev_fp", "fp").join(found, ["prev_fp", "fp"])
    return _matches(rows, F.col("start") - F.col("lpre") + F.col("o"), "seam")


def _may_edge(side: str, tiny: int) -> Column:
    own, other = ("lsuf", "prev_fp") if side == "left" else ("lpre", "next_fp")
    return (F.col(own) >= F.col("n") - tiny) & (F.col(own) > 0) & F.col(other).isNotNull() & (F.col("n") > 2 * tiny)


def edge_attempts(hits: DataFrame, records: Records, side: str) -> DataFrame:
    """Rows that consult the edge store, before the join: ``fp`` is the neighbour's, ``border`` where they meet."""
    own, other = ("lsuf", "prev_fp") if side == "left" else ("lpre", "next_fp")
    border = F.col("start") if side == "left" else F.col("start") + F.col("len")
    return hits.where(_may_edge(side, records.tiny)).select(*FILE, border.alias("border"), "kw_id", own, F.col(other).alias("fp"))


def edges(hits: DataFrame, records: Records, side: str) -> DataFrame:
    """Pairs that an edge record completes."""
    have = "lpre" if side == "left" else "lsuf"
    store = records.edge_hits.where(F.col(have) > 0).select("fp", "kw_id", have)
    tried = edge_attempts(hits, records, side)
    if records.small:
        met = tried.join(F.broadcast(store), ["fp", "kw_id"])
    else:
        tried = materialise(tried)
        met = store.join(F.broadcast(tried) if tried.count() <= ATTEMPTS else tried, ["fp", "kw_id"])
    return _pairs(met.withColumn("base", F.col("border") - F.col("lpre")), "edge")


def seams_by_fold(recipes: DataFrame, records: Records, dictionary: Dictionary) -> DataFrame:
    """Seam and edge matches by one ordered walk over the partials of each file and keyword.

    Edge records take part from the start, so the edge store isn't looked up;
    all partials are sorted instead, which pays where few chunks have any.
    """
    parts = records.chunk_hits.where("lpre > 0 or lsuf > 0").select("fp", "kw_id", "lpre", "lsuf", F.lit(False).alias("edge"))
    parts = parts.unionByName(records.edge_hits.select("fp", "kw_id", "lpre", "lsuf", F.lit(True).alias("edge")))

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = Cells(dictionary.keywords)
        last = None  # file, keyword, seq, lpre and kind of the row before
        for b in batches:
            out = []
            for backup, file, kw, seq, start, lpre, lsuf, edge in zip(*(c.to_pylist() for c in b.columns)):
                if last and lsuf and last[:4] == (backup, file, kw, seq - 1):
                    via = "edge" if edge or last[5] else "seam"
                    out += [(backup, file, kw, start - last[4] + o, via) for o in (table.get(kw, last[4], lsuf) if last[4] else ())]
                last = (backup, file, kw, seq, lpre, edge)
            cols = list(zip(*out)) or [()] * 5
            types = (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.string())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types)], COLUMNS)

    key = ["backup_id", "file_id", "kw_id"]
    rows = recipes.select("backup_id", "file_id", "seq", "start", "fp").join(records.side(parts), "fp")
    rows = rows.select(*key, "seq", "start", "lpre", "lsuf", "edge").repartition(*key).sortWithinPartitions(*key, "seq")
    return rows.mapInArrow(walk, "backup_id long, file_id long, kw_id int, offset long, via string")


class SpanWalk:
    """The state of a walk over rows sorted by file, keyword and seq: matches over three or more chunks.

    ``of(kw_id)`` gives a keyword's length and what turns ``lpre`` and ``lsuf`` into
    sets of lengths; ``at`` are the prefix lengths a whole chunk goes on from.  The
    state is the set of prefixes that end at the last chunk's end and have run
    through whole chunks since.
    """

    def __init__(self, of: Callable[[int], tuple[int, Callable, Callable]]):
        self.of = of
        self.group, self.last = None, -2
        self.live: set[int] = set()  # prefixes that end with the previous chunk
        self.through: set[int] = set()  # those that came through a whole chunk

    def step(self, group: tuple, kw: int, seq: int, start: int, size: int, lpre: int, lsuf: int, at) -> list[int]:
        """Offsets of the matches that end in this chunk."""
        n, prefixes, suffixes = self.of(kw)
        if group != self.group or seq != self.last + 1:
            self.live, self.through = set(), set()
        self.group, self.last = group, seq
        found = []
        if self.through and lsuf:
            ends = suffixes(lsuf)
            found = [start - p for p in self.through if n - p in ends]
        # a prefix of p bytes at the border before this chunk started p bytes earlier
        self.through = {p + size for p in self.live | self.through if p in at} if at else set()
        self.live = prefixes(lpre) if lpre else set()
        return found


def walk_spans(rows: DataFrame, of: Callable[[int], tuple[int, Callable, Callable]]) -> DataFrame:
    """Matches over three or more chunks, by a ``SpanWalk`` over ``rows(backup_id, file_id, kw_id, seq, start, len, lpre, lsuf, at)``.

    Only files where a keyword runs through a chunk are walked.
    """

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows sorted by file, keyword and seq; the state goes on from batch to batch."""
        state = SpanWalk(of)
        for b in batches:
            out = []
            for backup, file, kw, *rest in zip(*(c.to_pylist() for c in b.columns)):
                out += [(backup, file, kw, o) for o in state.step((backup, file, kw), kw, *rest)]
            cols = list(zip(*out)) or [(), (), (), ()]
            types = (pa.int64(), pa.int64(), pa.int32(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types)], ["backup_id", "file_id", "kw_id", "offset"])

    key = ["backup_id", "file_id", "kw_id"]
    rows = rows.select(*key, "seq", "start", "len", "lpre", "lsuf", "at")
    # a window, not a semi-join: behind a join by the same key Spark drops a repartition, and a join that turns into a broadcast then scatters the files
    own = W.partitionBy(*key).orderBy("seq").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    rows = rows.withColumn("__through", F.bool_or(F.size("at") > 0).over(own)).where("__through").drop("__through")
    rows = rows.sortWithinPartitions(*key, "seq")
    return rows.mapInArrow(walk, "backup_id long, file_id long, kw_id int, offset long")


def chains(cells: Cells) -> Callable[[int], tuple[int, Callable, Callable]]:
    """What ``SpanWalk`` asks about plain keywords."""

    def of(kw: int) -> tuple[int, Callable, Callable]:
        ahead, back = cells.borders(kw)
        return len(cells.keywords[kw]), lambda i: set(prefix_chain(ahead, i)), lambda j: set(prefix_chain(back, j))

    return of


def spans(recipes: DataFrame, records: Records, dictionary: Dictionary) -> DataFrame:
    """Matches over three or more chunks."""
    if records.infix is None:
        raise ValueError("run the scan pass with spanning=True")
    hits = records.chunk_hits.select("fp", "kw_id", "lpre", "lsuf").unionByName(records.edge_hits)
    both = hits.join(records.infix, ["fp", "kw_id"], "full").na.fill(0, ["lpre", "lsuf"])
    rows = recipes.select("backup_id", "file_id", "seq", "start", "len", "fp").join(both, "fp")
    return walk_spans(rows, chains(Cells(dictionary.keywords))).withColumn("via", F.lit("span"))


def _beside(rows: DataFrame, records: DataFrame, key: str, test: Column, value: str, name: str) -> DataFrame:
    """Left-join ``value`` of a neighbour's record as ``name`` where ``test`` holds; other rows keep their own key, so none is hot."""
    other = records.select(F.col("fp").alias(f"__fp_{name}"), F.col("kw_id").alias(f"__kw_{name}"), F.col(value).alias(name))
    ask = F.coalesce(test, F.lit(False))
    on = (F.when(ask, F.col(key)).otherwise(F.col("fp")) == F.col(f"__fp_{name}")) & (F.col("kw_id") == F.col(f"__kw_{name}")) & ask
    return rows.join(other, on, "left")


def _attempts(rows: DataFrame) -> DataFrame:
    """One row per attempt: ``(backup_id, file_id, kw_id, base, lpre, lsuf, offs, via)``."""
    none, zero = F.lit(None).cast("array<int>"), F.lit(0)

    def one(test: Column, via: str, base: Column, lpre: Column, lsuf: Column, offs: Column = none) -> Column:
        return F.when(test, F.struct(base.alias("base"), lpre.cast("int").alias("lpre"), lsuf.cast("int").alias("lsuf"), offs.alias("offs"), F.lit(via).alias("via")))

    c = F.col
    tries = [one(F.size("offs") > 0, "exact", c("start"), zero, zero, c("offs")), one(c("ahead").isNotNull(), "seam", c("start") - c("ahead"), c("ahead"), c("lsuf"))]
    if "edge_ahead" in rows.columns:
        tries.append(one(c("edge_ahead").isNotNull(), "edge", c("start") - c("edge_ahead"), c("edge_ahead"), c("lsuf")))
        tries.append(one(c("edge_behind").isNotNull(), "edge", c("start") + c("len") - c("lpre"), c("lpre"), c("edge_behind")))
    return rows.select(*FILE, "kw_id", F.explode(F.array_compact(F.array(*tries))).alias("t")).select(*FILE, "kw_id", "t.*")


def attempts(recipes: DataFrame, records: Records, own: DataFrame) -> DataFrame:
    """All that recipe rows may give with the regular records ``own`` and the edge store."""
    rows = recipes.select(*FILE, "start", "len", "fp", "prev_fp", "next_fp").join(records.side(own), "fp")
    before = records.side(records.chunk_hits.where("lpre > 0"))
    rows = _beside(rows, before, "prev_fp", (F.col("lsuf") > 0) & F.col("prev_fp").isNotNull(), "lpre", "ahead")
    if not records.tiny:
        return _attempts(rows)
    if records.small:
        for side, key, have, name in (("left", "prev_fp", "lpre", "edge_ahead"), ("right", "next_fp", "lsuf", "edge_behind")):
            rows = _beside(rows, F.broadcast(records.edge_hits.where(F.col(have) > 0)), key, _may_edge(side, records.tiny), have, name)
        return _attempts(rows)
    rows = materialise(rows.drop("__fp_ahead", "__kw_ahead"))
    return _attempts(rows).unionByName(edges(rows, records, "left")).unionByName(edges(rows, records, "right"))


def _at_once(recipes: DataFrame, records: Records, dictionary: Dictionary, offs: Column) -> DataFrame | None:
    """``(backup_id, file_id, kw_id, offset, via)`` in one pass over the recipes, if records and cells are few enough for it."""
    if not records.small or records.raw is None or seam_size(dictionary) > SEAM_OFFSETS:
        return None
    c, none = F.col, F.array().cast("array<int>")
    own = records.raw.where("size(offs) > 0 or lsuf > 0").select("fp", "kw_id", "n", "lsuf", offs.alias("offs"), "edge")
    before = records.raw.where("lpre > 0").select(c("fp").alias("__fp"), c("kw_id").alias("__kw"), c("lpre").alias("ahead"), c("edge").alias("__edge"))
    cells = as_table(recipes.sparkSession, seam_rows(dictionary)).select(c("kw_id").alias("__k"), c("lpre").alias("__i"), c("lsuf").alias("__j"), c("offs").alias("cell"))
    rows = recipes.select(*FILE, "start", "fp", "prev_fp").join(F.broadcast(own), "fp")
    meet = (c("prev_fp") == c("__fp")) & (c("kw_id") == c("__kw")) & (c("lsuf") + c("ahead") >= c("n"))
    rows = rows.join(F.broadcast(before), meet, "left")
    rows = rows.join(F.broadcast(cells), (c("kw_id") == c("__k")) & (c("ahead") == c("__i")) & (c("lsuf") == c("__j")), "left")
    via = F.when(c("edge") | c("__edge"), "edge").otherwise("seam")
    inside = F.transform("offs", lambda o: F.struct((c("start") + o).alias("offset"), F.lit("exact").alias("via")))
    across = F.transform(F.coalesce("cell", none), lambda o: F.struct((c("start") - c("ahead") + o).alias("offset"), via.alias("via")))
    return rows.select(*FILE, "kw_id", F.inline(F.concat(inside, across)))


def files_only(recipes: DataFrame, records: Records, dictionary: Dictionary, *, spanning: bool = False) -> DataFrame:
    """``(backup_id, file_id, kw_id)``, repeated, of the files that hold a keyword.

    An exact hit is enough for a row, so neither offsets nor location lists are read.
    """
    none = F.array().cast("array<int>")
    out = _at_once(recipes, records, dictionary, F.when(F.size("offs") > 0, F.array(F.lit(0))).otherwise(none))
    if out is None:
        inside = F.when(F.col("n_exact") > 0, F.array(F.lit(0))).otherwise(none)
        own = records.chunk_hits.select("fp", "kw_id", "n", "lpre", "lsuf", inside.alias("offs"))
        out = with_cells(attempts(recipes, records, own), dictionary).where(F.size("offs") > 0)
    out = out.select(*FILE, "kw_id")
    return out.unionByName(spans(recipes, records, dictionary).select(*FILE, "kw_id")) if spanning else out


def attribute(store: DedupStore, records: Records, dictionary: Dictionary, *, recipes: DataFrame | None = None, strategy: str = "join", spanning: bool = False, lists: str = "inline") -> DataFrame:
    """All matches: ``(backup_id, file_id, kw_id, offset, via)``.

    ``strategy`` of the seams: ``join`` on the neighbour's fingerprint, ``window``
    over hit rows, ``pairs`` of distinct neighbours, ``fold`` of a file's partials
    in order (edges too).
    """
    recipes = store.recipes if recipes is None else recipes
    if strategy == "join":
        out = _at_once(recipes, records, dictionary, F.col("offs")) if lists == "inline" else None
        if out is None:
            out = _found(attempts(recipes, records, regular_records(records, lists)), dictionary)
    elif strategy in ("window", "pairs", "fold"):
        hits = with_hits(recipes, records)
        if strategy == "window":
            seam = _found(_pairs(seams_by_window(hits), "seam"), dictionary)
        else:
            seam = seams_by_pairs(recipes, records, dictionary) if strategy == "pairs" else seams_by_fold(recipes, records, dictionary)
        out = exact(recipes, records, lists).unionByName(seam)
        for side in ("left", "right") if records.tiny and strategy != "fold" else ():
            out = out.unionByName(_found(edges(hits, records, side), dictionary))
    else:
        raise ValueError("strategy is join, window, pairs or fold")
    return out.unionByName(spans(recipes, records, dictionary)) if spanning else out
