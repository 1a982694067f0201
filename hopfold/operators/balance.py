"""Placing roots on workers: partitions, costs, balancing plans, and what messages between partitions cost."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, replace
from itertools import count

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hopfold.functions.rng import draw
from hopfold.graph import PropertyGraph
from hopfold.operators.folds import Fold, fold_groups
from hopfold.operators.hierarchy import BROADCAST_MIDDLES, DependencyHierarchy, running_sums
from hopfold.operators.strategies import fold_hierarchy
from hopfold.session import ship
from hopfold.staging import stage

THRESHOLD = 1.2
PLANS = 5
#: Records of the roots of one tile, and ends in it: what a task of the cut goes through, and what it holds.
TILE_RECORDS = 1_000_000_000
TILE_ENDS = 4_000_000
#: Records whose pairs are told apart at once, and cells a record up to which that is done by bits.
STRIP = 2_000_000
CELLS = 16
#: Ends whose bits are held at once.
COLUMNS = 16384
#: Plans of one word of the search.
WORD = 62
#: Bits of the number of a vertex; those above hold its parts in several plans.
ID_BITS = 40


def hash_parts(vertices: DataFrame, k: int) -> DataFrame:
    """(vid, part) by a hash of the id, which keeps no vertex type together."""
    return vertices.select("vid", (draw(F.col("vid")) % k).cast("long").alias("part"))


def labelprop_round(g: PropertyGraph, labels: DataFrame) -> DataFrame:
    """One round: every vertex takes the label most of its in-neighbours have (ties to the smaller), or keeps its own."""
    votes = g.edges.select("src", "dst").distinct().join(labels.select(F.col("vid").alias("src"), F.col("part").alias("p")), "src").groupBy("dst", "p").agg(F.count("*").alias("n"))
    best = votes.groupBy("dst").agg(F.max_by("p", F.struct("n", -F.col("p"))).alias("p"))
    return labels.join(best.withColumnRenamed("dst", "vid"), "vid", "left").select("vid", F.coalesce("p", "part").alias("part"))


def labelprop_parts(g: PropertyGraph, k: int, rounds: int = 3, slack: float = 1.1) -> DataFrame:
    """(vid, part): label propagation from hash parts; what goes over the cap of a part goes to the hash part instead."""
    start = hash_parts(g.vertices, k)
    labels = start
    for _ in range(rounds):
        labels = stage(labelprop_round(g, labels), "labels")
    cap = int(slack * -(-g.vertices.count() // k))
    # ranks inside a part in hash ranges with counted offsets, as one part may hold nearly all vertices
    spread = labels.withColumn("r", (draw(F.col("vid"), "cap") % 64).cast("int"))
    sizes = spread.groupBy("part", "r").agg(F.count("*").alias("n"))
    before = sizes.select("part", "r", F.coalesce(F.sum("n").over(Window.partitionBy("part").orderBy("r").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    place = spread.withColumn("i", F.row_number().over(Window.partitionBy("part", "r").orderBy("vid"))).join(before, ["part", "r"])
    over = F.col("before") + F.col("i") > cap
    first = start.select("vid", F.col("part").alias("home"))
    return place.join(first, "vid").select("vid", F.when(over, F.col("home")).otherwise(F.col("part")).alias("part"))


def cost_metrics(h: DependencyHierarchy, d: int) -> DataFrame:
    """(root, n, m): records of each type, and the size of one (leaves times width)."""
    t = h.tree.types
    if h.paths is not None:  # from the edges, as a record's size is known
        by = h.record_counts().groupBy("root").agg(*[F.coalesce(F.sum(F.when(F.col("type_rank") == k, F.col("n"))), F.lit(0)).alias(f"n{k}") for k in range(t)])
        return by.select("root", F.array(*[F.col(f"n{k}") for k in range(t)]).alias("n"), F.array(*[F.when(F.col(f"n{k}") > 0, F.lit(3 * d)).otherwise(0).cast("long") for k in range(t)]).alias("m"))
    counts = [F.count(F.when(F.col("type_rank") == k, 1)).alias(f"n{k}") for k in range(t)]
    sizes = [F.coalesce(F.max(F.when(F.col("type_rank") == k, F.size("leaves"))), F.lit(0)).cast("long").alias(f"m{k}") for k in range(t)]
    g = h.records.groupBy("root").agg(*counts, *sizes)
    return g.select("root", F.array(*[F.col(f"n{k}") for k in range(t)]).alias("n"), F.array(*[F.col(f"m{k}") * d for k in range(t)]).alias("m"))


def static_cost(metrics: DataFrame) -> DataFrame:
    """(root, cost): sum over types of count times size."""
    return metrics.select("root", F.aggregate(F.zip_with("n", "m", lambda a, b: a * b), F.lit(0).cast("long"), lambda acc, x: acc + x).cast("double").alias("cost"))


def _terms(metrics: DataFrame) -> list:
    """1, n, m, n*m, n**2 over the totals of a root: the polynomial of degree two that costs are fitted on."""
    n = F.aggregate("n", F.lit(0).cast("long"), lambda a, x: a + x).cast("double")
    m = F.aggregate(F.zip_with("n", "m", lambda a, b: a * b), F.lit(0).cast("long"), lambda a, x: a + x).cast("double")
    del metrics
    return [F.lit(1.0), n, m, n * n, n * m]


@dataclass
class CostModel:
    coefficients: list[float]

    def predict(self, metrics: DataFrame) -> DataFrame:
        return metrics.select("root", sum((t * float(c) for t, c in zip(_terms(metrics), self.coefficients, strict=True)), F.lit(0.0)).alias("cost"))


def gram(metrics_with_cost: DataFrame) -> DataFrame:
    """(i, j, value): sums of products of the terms (j = number of terms: with the cost), one aggregate over all roots."""
    t = _terms(metrics_with_cost)
    full = [*t, F.col("cost")]
    pairs = [(i, j) for i in range(len(t)) for j in range(i, len(full))]
    one = metrics_with_cost.agg(*[F.sum(full[i] * full[j]).alias(f"g{i}_{j}") for i, j in pairs])
    cells = F.explode(F.array(*[F.struct(F.lit(i).cast("long").alias("i"), F.lit(j).cast("long").alias("j"), F.col(f"g{i}_{j}").alias("value")) for i, j in pairs]))
    return one.select(cells.alias("c")).select("c.i", "c.j", "c.value")


def fit_cost(metrics_with_cost: DataFrame) -> CostModel:
    """Least squares from the sums of products; a small matrix is solved on the driver."""
    cells = {(r["i"], r["j"]): r["value"] or 0.0 for r in gram(metrics_with_cost).collect()}  # fifteen and five numbers
    p = 5
    a = np.array([[cells[min(i, j), max(i, j)] for j in range(p)] for i in range(p)])
    b = np.array([cells[i, p] for i in range(p)])
    scale = np.sqrt(np.maximum(np.diag(a), 1e-12))
    return CostModel(list(np.linalg.lstsq(a / np.outer(scale, scale), b / scale, rcond=1e-10)[0] / scale))


def type_terms(types: int) -> list:
    """1, then n_t and n_t * m_t of every type t: what a root's cost is fitted on when types cost differently."""
    n, m = ([F.get(c, F.lit(t)).cast("double") for t in range(types)] for c in ("n", "m"))
    return [F.lit(1.0), *n, *[a * b for a, b in zip(n, m, strict=True)]]


@dataclass
class TypeCostModel:
    coefficients: list[float]
    error: float = 0.0  # largest relative error over the parts it was fitted on

    def predict(self, metrics: DataFrame) -> DataFrame:
        terms = type_terms((len(self.coefficients) - 1) // 2)
        return metrics.select("root", sum((t * float(c) for t, c in zip(terms, self.coefficients, strict=True)), F.lit(0.0)).alias("cost"))


def measure_parts(h: DependencyHierarchy, features: DataFrame, parts: DataFrame, folds: tuple[Fold, ...], d: int) -> list[tuple[int, float]]:
    """(part, seconds): the log of one epoch, each part's roots folded on their own."""
    log = []
    placed = stage(h.records.join(parts.select(F.col("vid").alias("root"), "part"), "root"), "placed")
    for part in sorted(r["part"] for r in parts.select("part").distinct().collect()):  # a row a part
        mine = replace(h, records=placed.where(F.col("part") == part).drop("part"), paths=None)
        began = time.time()
        fold_hierarchy(mine, features, folds, d).write.format("noop").mode("overwrite").save()
        log.append((part, time.time() - began))
    return log


def fit_measured(metrics: DataFrame, log: list[tuple[DataFrame, list[tuple[int, float]]]], types: int) -> TypeCostModel:
    """Costs of no less than zero for every term, from logs of parts: each is (placement, (part, seconds)).

    A part's seconds are the sum of its roots' terms, so the table that comes to
    the driver has a row a part and epoch. Few parts do not tell all terms
    apart: a small pull towards equal costs of all records settles the rest.
    """
    terms = type_terms(types)
    names = [f"c{i}" for i in range(len(terms))]
    rows, seconds = [], []
    for parts, measured in log:
        sums = metrics.join(parts.select(F.col("vid").alias("root"), "part"), "root").groupBy("part").agg(*[F.sum(t).alias(n) for t, n in zip(terms, names, strict=True)])
        by_part = {r["part"]: [r[n] for n in names] for r in sums.collect()}
        for part, took in measured:
            rows.append(by_part.get(part, [0.0] * len(names)))
            seconds.append(took)
    a, b = np.array(rows, float), np.array(seconds)
    scale = np.maximum(a.max(axis=0), 1e-12)
    x = a / scale
    share = np.full(x.shape[1], b.mean() / max(1.0, x.sum(axis=1).mean()))
    for _ in range(500):  # projected steps on least squares with the pull
        step = x.T @ (x @ share - b) + 1e-3 * (share - share.mean())
        share = np.maximum(0.0, share - step / (np.linalg.norm(x, 2) ** 2 + 1e-3))
    fitted = x @ share
    return TypeCostModel(list(share / scale), float(np.max(np.abs(fitted - b) / np.maximum(b, 1e-9))))


@dataclass
class BalanceStep:
    before: float
    after: float
    cut: int
    plans: int
    error: float


def balance_online(h: DependencyHierarchy, features: DataFrame, parts: DataFrame, folds: tuple[Fold, ...], d: int, epochs: int = 2, threshold: float = THRESHOLD, plans: int = PLANS) -> list[BalanceStep]:
    """Epoch after epoch: log what the parts cost, fit it, and if the fitted cost of a part is over the threshold, look at
    several plans, move by the best, and go on from there."""
    metrics, induced = stage(cost_metrics(h, d), "metrics"), stage(induced_graph(h), "induced")
    log: list = []
    steps = []
    for _ in range(epochs):
        log.append((parts, measure_parts(h, features, parts, folds, d)))
        model = fit_measured(metrics, log, h.tree.types)
        costs = stage(model.predict(metrics), "costs")
        before = balance_factor(costs, parts).agg(F.max("factor")).first()[0]
        after, looked = parts, []
        if before > threshold:
            after, looked = rebalance(induced, parts, costs, plans, threshold)
            after = stage(after, "parts")
        then = balance_factor(costs, after).agg(F.max("factor")).first()[0]
        steps.append(BalanceStep(before, then, int(cut_edges(induced, after).first()["cut"]), len(looked), model.error))
        parts = after
    return steps


def sample_log(metrics: DataFrame, share: float, seed: int = 1) -> DataFrame:
    """The roots whose draw falls below the share (a sampling operator)."""
    return metrics.where(draw(F.col("root"), "log", seed) < int(share * 2**32))


def balance_factor(costs: DataFrame, parts: DataFrame) -> DataFrame:
    """(part, cost, factor): cost of each part and its ratio to the mean part."""
    per = parts.join(costs.select(F.col("root").alias("vid"), "cost"), "vid", "left").groupBy("part").agg(F.sum(F.coalesce("cost", F.lit(0.0))).alias("cost"))
    mean = per.agg((F.sum("cost") / F.count("*")).alias("mean"))
    return per.crossJoin(F.broadcast(mean)).select("part", "cost", F.when(F.col("mean") > 0, F.col("cost") / F.col("mean")).otherwise(F.lit(1.0)).alias("factor"))


def induced_graph(h: DependencyHierarchy) -> DataFrame:
    """(a, b): root and leaf of every record, each pair once, loops left out."""
    return h.records.select(F.col("root").alias("a"), F.explode("leaves").alias("b")).where("a <> b").distinct()


@dataclass(frozen=True)
class InducedPaths:
    """The induced graph of paths over one vertex, not listed: a root's pairs are the ends of its middles, and the middles.

    ``links`` (root, type_rank, mid) make records, ``ends`` (type_rank, mid,
    end) has each middle among its own ends. There are about as many of both as
    edges. Loops come along, and an end may come twice; neither changes a cut.
    ``totals`` (root, type_rank, n, links) counts records and links of roots, ``sizes`` (type_rank, mid, n) ends of middles.
    """

    links: DataFrame
    ends: DataFrame
    totals: DataFrame
    sizes: DataFrame
    #: As of ``Paths``; here a middle's ends are its roots and itself.
    mirrored: bool = False


def induced_paths(h: DependencyHierarchy) -> InducedPaths:
    """The pairs of ``induced_graph`` where records are paths over one vertex."""
    paths = h.paths if h.paths.totals is not None else h.paths.tallied()
    links = paths.links if paths.mirrored else paths.kept().sized  # without those that make no record
    held = paths.sizes.where(F.col("n") > int(paths.simple)) if paths.mirrored else paths.sizes  # a root alone with its middle makes none
    ends = paths.ends.select("type_rank", "mid", "end").unionByName(held.select("type_rank", "mid", F.col("mid").alias("end")))
    return InducedPaths(links.select("root", "type_rank", "mid"), ends, paths.totals, held, paths.mirrored)


def cut_edges(induced: DataFrame | InducedPaths, parts: DataFrame) -> DataFrame:
    """(cut): induced edges between parts."""
    if isinstance(induced, InducedPaths):
        return _path_cuts(induced, parts.select(F.lit(0).alias("plan"), "vid", "part")).select("cut")
    pa = parts.select(F.col("vid").alias("a"), F.col("part").alias("pa"))
    pb = parts.select(F.col("vid").alias("b"), F.col("part").alias("pb"))
    return induced.join(pa, "a").join(pb, "b").agg(F.count(F.when(F.col("pa") != F.col("pb"), 1)).alias("cut"))


def _plan_cuts(induced: DataFrame | InducedPaths, every: DataFrame) -> DataFrame:
    """(plan, cut): induced edges between the parts of each plan; ``every`` is (plan, vid, part)."""
    if isinstance(induced, InducedPaths):
        return _path_cuts(induced, every)
    ends = [every.select("plan", F.col("vid").alias(c), F.col("part").alias(f"p{c}")) for c in "ab"]
    return induced.join(ends[0], "a").join(ends[1], ["plan", "b"]).groupBy("plan").agg(F.count(F.when(F.col("pa") != F.col("pb"), 1)).alias("cut"))


def _path_cuts(induced: InducedPaths, every: DataFrame) -> DataFrame:
    """(plan, cut) without a list of pairs.

    Vertices are numbered in order of their kind (the first type they are roots
    of) and their ids and dealt to blocks: roots by their records, ends by their
    number. A tile is a block of roots and a block of ends with the middles
    between them; its pairs are in no other tile. Only lists of roots and ends of
    a middle are sent, once to each tile they meet in. If roots are ends, a pair
    of blocks is one tile for both ways, and pairs with middles are counted as links.
    """
    spark, keys = every.sparkSession, ["type_rank", "mid"]
    ship(spark)
    plans = sorted(r["plan"] for r in every.select("plan").distinct().collect())  # a row a plan
    labels = sorted(r["part"] for r in every.select("part").distinct().collect())  # a row a part
    bits = max(1, (len(labels) - 1).bit_length())
    at_once = max(1, (62 - ID_BITS) // bits)
    as_root = induced.totals.groupBy(F.col("root").alias("vid")).agg(F.sum("n").alias("work"), F.min("type_rank").alias("kind"))
    held = induced.totals.select(F.col("root").alias("vid"), "links") if induced.mirrored else induced.ends.select(F.col("end").alias("vid"), F.lit(1).alias("links"))
    as_end = held.unionByName(induced.sizes.select(F.col("mid").alias("vid"), F.lit(1).alias("links"))).groupBy("vid").agg(F.sum("links").alias("held"))
    sizes = every.where(F.col("plan") == plans[0]).select("vid", F.lit(1).alias("one")).join(as_root, "vid", "left").join(as_end, "vid", "left")
    sizes = sizes.fillna(0, ["work", "held"]).withColumn("key", F.struct(F.coalesce("kind", F.lit(-1)).alias("kind"), "vid"))
    sums = stage(running_sums(sizes, "key", "one", "work", "held"), "numbers")
    work = sums.agg(F.sum("work")).first()[0] or 0
    wide = min(TILE_RECORDS, max(TILE_RECORDS // 16, work // (4 * spark.sparkContext.defaultParallelism)))
    i, j = F.col("__before_work") / wide, F.col("__before_held") / TILE_ENDS
    i, j = (i / 2 + j, i / 2 + j) if induced.mirrored else (i, j)
    blocks = sums.select("vid", F.col("__before_one").alias("no"), F.floor(i).cast("int").alias("i"), F.floor(j).cast("int").alias("j"))
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions", "200")), 2 * int(work // wide))  # tiles are small and their work is not
    out: DataFrame | None = None
    for lo in range(0, len(plans), at_once):
        some = plans[lo : lo + at_once]
        place = spark.createDataFrame([(p, q, k << (bits * at)) for at, p in enumerate(some) for k, q in enumerate(labels)], "plan int, part long, code long")
        codes = every.join(F.broadcast(place), ["plan", "part"]).groupBy("vid").agg(F.sum("code").alias("code"))  # plans x parts rows
        known = stage(blocks.join(codes, "vid").select("vid", "i", "j", (F.col("no") + F.shiftleft("code", ID_BITS)).alias("id")), "known")
        n = int(spark.conf.get("spark.sql.shuffle.partitions", "200"))  # lists are made where they meet, so rows are sent once
        roots = induced.links.join(known.withColumnRenamed("vid", "root"), "root").repartition(n, *keys).groupBy("i", *keys).agg(F.collect_list("id").alias("roots"))
        if induced.mirrored:
            roots = stage(roots, "lists")
            ends = roots.select(F.col("i").alias("j"), *keys, F.col("roots").alias("ends"))
        else:
            ends = induced.ends.join(known.withColumnRenamed("vid", "end"), "end").repartition(n, *keys).groupBy("j", *keys).agg(F.collect_list("id").alias("ends"))
        tiles = roots.join(ends, keys).where(F.lit(True) if not induced.mirrored else F.col("i") <= F.col("j")).select("i", "j", "roots", "ends").repartition(tasks, "i", "j")
        found = tiles.groupBy("i", "j").applyInArrow(_tile_counter(len(some), bits, ID_BITS, induced.mirrored), "at int, cut long")
        if induced.mirrored:
            found = found.unionByName(_link_cuts(induced, known.select("vid", F.shiftright("id", ID_BITS).alias("code")), len(some), bits))
        rows = {r["at"]: r["cut"] for r in found.groupBy("at").agg(F.sum("cut").alias("cut")).collect()}  # a row a plan
        part = spark.createDataFrame([(p, rows.get(at, 0)) for at, p in enumerate(some)], "plan int, cut long")
        out = part if out is None else out.unionByName(part)
    return out


def _link_cuts(induced: InducedPaths, codes: DataFrame, plans: int, bits: int) -> DataFrame:
    """(at, cut): links of middles that make records, by place of the plan; ``codes`` is (vid, code)."""
    middles = induced.sizes.join(codes.withColumnsRenamed({"vid": "mid", "code": "there"}), "mid").select("type_rank", "mid", "there")
    if induced.sizes.count() <= BROADCAST_MIDDLES:
        middles = F.broadcast(middles)
    both = induced.links.join(codes.withColumnRenamed("vid", "root"), "root").join(middles, ["type_rank", "mid"])
    differ = F.col("code").bitwiseXOR(F.col("there"))
    cuts = both.agg(*[F.count(F.when(differ.bitwiseAND(((1 << bits) - 1) << (bits * p)) != 0, 1)).alias(f"c{p}") for p in range(plans)])
    return cuts.select(F.posexplode(F.array(*[F.col(f"c{p}") for p in range(plans)])).alias("at", "cut"))


def _tile_counter(plans: int, bits: int, shift: int, turned: bool) -> Callable[[pa.Table], pa.Table]:
    def run(tile: pa.Table) -> pa.Table:
        times = 2 if turned and tile.column("i")[0] != tile.column("j")[0] else 1
        return pa.table({"at": pa.array(range(plans), pa.int32()), "cut": pa.array([times * c for c in tile_cuts(tile, plans, bits, shift)], pa.int64())})

    return run


def _lists(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Lengths of lists and all their values."""
    lengths = [c.value_lengths().to_numpy() for c in column.chunks]
    return np.concatenate(lengths).astype(np.int64), np.concatenate([c.flatten().to_numpy() for c in column.chunks])


def tile_cuts(tile: pa.Table, plans: int, bits: int, shift: int = ID_BITS) -> list[int]:
    """Different pairs of roots and ends of a tile that each plan cuts. A row of it is the roots and the ends of one middle, numbers with parts above."""
    n_roots, roots = _lists(tile.column("roots"))
    n_ends, ends = _lists(tile.column("ends"))
    rows, row = np.unique(roots, return_inverse=True)
    cols, col = np.unique(ends, return_inverse=True)
    order = np.argsort(row, kind="stable")
    row, middle = row[order], np.repeat(np.arange(len(n_roots)), n_roots)[order]
    of, cuts = np.repeat(np.arange(len(n_ends)), n_ends), np.zeros(plans, np.int64)
    for c in range(0, len(cols), COLUMNS):
        here = slice(None) if len(cols) <= COLUMNS else np.flatnonzero((col >= c) & (col < c + COLUMNS))
        length = np.bincount(of[here], minlength=len(n_ends))
        some = np.flatnonzero(length[middle])
        held, link = np.unique(row[some], return_index=True)
        code = rows[held] >> shift, cols[c : c + COLUMNS] >> shift
        cuts += _block_cuts(*code, np.append(link, len(some)), middle[some], length, col[here] - c, plans, bits)
    return [int(x) for x in cuts]


def _block_cuts(row_code: np.ndarray, col_code: np.ndarray, link: np.ndarray, middle: np.ndarray, n_ends: np.ndarray, ends: np.ndarray, plans: int, bits: int) -> np.ndarray:
    """Cuts of a few columns. A row has the middles from its ``link`` to the next one's; the ends of all middles follow each other.

    Rows are done in strips: as a bit a cell, where middles of many ends are one
    row of bits each, or, if the pairs are few, as numbers of cells in order.
    """
    words, cuts, lo = -(-len(col_code) // 64), np.zeros(plans, np.int64), 0
    start = np.cumsum(n_ends) - n_ends
    many = np.flatnonzero(n_ends >= max(2, words // 4))
    bit_row = np.full(len(n_ends), -1)
    bit_row[many] = np.arange(len(many))
    bit_row = bit_row[middle]
    packed = np.empty((len(many), words), np.uint64)
    for m in range(0, len(many), 1024):
        some = many[m : m + 1024]
        packed[m : m + 1024] = _bits(ends[_runs(start[some], n_ends[some])] + np.repeat(np.arange(len(some)) * words * 64, n_ends[some]), len(some), words)
    first, length = start[middle], n_ends[middle]
    before = np.concatenate([[0], np.cumsum(length)])[link]  # records of the rows before
    ones = (1 << bits) - 1
    # for each plan: its columns that are elsewhere than a part, and the place of a row's part among them
    away = []
    for p in range(plans):
        parts, at = np.unique((row_code >> (bits * p)) & ones, return_inverse=True)
        other = ((col_code >> (bits * p)) & ones) != parts[:, None]
        cell = np.flatnonzero(np.pad(other, ((0, 0), (0, words * 64 - len(col_code)))))
        away.append((_bits(cell, len(parts), words), at))
    while lo < len(row_code):
        hi = max(lo + 1, int(np.searchsorted(before, before[lo] + STRIP, "right")) - 1)
        a, b, records = link[lo], link[hi], int(before[hi] - before[lo])
        at_row = np.repeat(np.arange(hi - lo), np.diff(link[lo : hi + 1]))
        as_bits = (hi - lo) * words * 64 <= CELLS * records
        each = np.flatnonzero(bit_row[a:b] < 0) if as_bits else np.arange(b - a)
        wide = words * 64 if as_bits else len(col_code)
        keys = ends[_runs(first[a:b][each], length[a:b][each])] + np.repeat(at_row[each] * wide, length[a:b][each])
        if as_bits:
            found = _bits(keys, hi - lo, words)
            each = np.flatnonzero(bit_row[a:b] >= 0)
            sets, ends_at = bit_row[a:b][each], np.searchsorted(at_row[each], np.arange(hi - lo + 1))
            for r in range(hi - lo):
                for s in range(ends_at[r], ends_at[r + 1], 4096):
                    found[r] |= np.bitwise_or.reduce(packed[sets[s : min(s + 4096, ends_at[r + 1])]], axis=0)
            for p, (masks, at) in enumerate(away):
                cuts[p] += int(np.bitwise_count(found & masks[at[lo:hi]]).sum(dtype=np.int64))
        else:
            keys.sort()
            keys = keys[np.concatenate([[True], keys[1:] != keys[:-1]])]
            r, c = np.divmod(keys, len(col_code))
            differ = row_code[lo + r] ^ col_code[c]
            for p in range(plans):
                cuts[p] += np.count_nonzero(differ & (ones << (bits * p)))
        lo = hi
    return cuts


def _runs(first: np.ndarray, length: np.ndarray) -> np.ndarray:
    """first, first + 1, ... of each, as many as its length."""
    return np.arange(int(length.sum())) + np.repeat(first - (np.cumsum(length) - length), length)


def _bits(cells: np.ndarray, rows: int, words: int) -> np.ndarray:
    """Rows of words in which the bits of the given cells are set."""
    flags = np.zeros(rows * words * 64, bool)
    flags[cells] = True
    return np.packbits(flags, bitorder="little").view(np.uint64).reshape(rows, words)


def _inside(induced: DataFrame | InducedPaths, home: DataFrame) -> Callable[[DataFrame], DataFrame]:
    """A step of the search: from (word, vid, mask) of a level to (word, vid, mask) next to them in their part; ``home`` is (part, vid).

    Over paths a step enters middles, from the side of roots or of ends, and
    leaves them on the other; where the sides are the same, there is one.
    """
    plans = F.bit_or("mask").alias("mask")
    if isinstance(induced, DataFrame):
        home = home.withColumnRenamed("vid", "a")
        both = induced.unionByName(induced.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct()
        near = both.join(home, "a").join(home.withColumnsRenamed({"a": "b", "part": "pb"}), "b").where(F.col("part") == F.col("pb"))
        near = stage(near.select("a", "b"), "inside")
        return lambda frontier: frontier.withColumnRenamed("vid", "a").join(near, "a").groupBy("word", F.col("b").alias("vid")).agg(plans)
    side = lambda rows, no, end: rows.select(F.lit(no).alias("side"), "type_rank", "mid", F.col(end).alias("vid"))
    both, other = side(induced.ends, 1, "end"), F.col("side")
    if not induced.mirrored:
        both, other = both.unionByName(side(induced.links, 0, "root")), 1 - F.col("side")
    both = stage(both.join(home, "vid"), "sides")
    middle = ["side", "part", "type_rank", "mid"]

    def step(frontier: DataFrame) -> DataFrame:
        entered = stage(frontier.join(both, "vid").groupBy("word", *middle).agg(plans).withColumn("side", other), "middles")
        return entered.join(both, middle).groupBy("word", "vid").agg(plans)

    return step


def grow_regions(induced: DataFrame | InducedPaths, members: DataFrame, seeds: DataFrame, budget: float) -> DataFrame:
    """(plan, part, vid, cost, keep): members of parts in breadth-first order from each plan's seed in them; those within the budget of cost stay.

    ``members`` is (part, vid, cost), ``seeds`` (plan, part, vid). All plans and
    parts are searched at once, a job a level. The order is (distance, vid),
    however long the search goes on; vertices it does not reach come last. A
    vertex of a level is one row for ``WORD`` plans, with a bit for each of them.
    """
    seeds = stage(seeds.select("plan", "part", "vid"), "seeds")
    step = _inside(induced, members.select("part", "vid"))
    word, bit = F.floor(F.col("plan") / WORD).cast("int").alias("word"), F.expr(f"shiftleft(1L, CAST(pmod(plan, {WORD}) AS INT))")
    frontier, wanted = seeds.groupBy(word, "vid").agg(F.bit_or(bit).alias("mask")), seeds.count()
    reached = frontier.withColumn("dist", F.lit(0))
    every = seeds.select("plan", word, bit.alias("bit"), "part")
    ranked = lambda rows: rows.join(F.broadcast(every.select("plan", "word", "bit").distinct()), "word").where(F.col("mask").bitwiseAND(F.col("bit")) != 0).select("plan", "vid", "dist")
    for k in count(1):
        known = reached.groupBy("word", "vid").agg(F.bit_or("mask").alias("known"))
        nxt = step(frontier).join(known, ["word", "vid"], "left").withColumn("mask", F.col("mask").bitwiseAND(F.bitwise_not(F.coalesce("known", F.lit(0)))))
        frontier = stage(nxt.where("mask <> 0").select("word", "vid", "mask"), "frontier")
        if frontier.isEmpty():
            break
        reached = reached.unionByName(frontier.withColumn("dist", F.lit(k)))
        if k % 16 == 0:
            reached = stage(reached, "reached")
            full = members.join(ranked(reached), "vid").groupBy("plan", "part").agg(F.sum("cost").alias("c")).where(F.col("c") > budget)
            if full.count() == wanted:
                break  # nothing further off can stay
    ordered = seeds.select("plan", "part").join(members, "part").join(ranked(reached), ["plan", "vid"], "left")
    ordered = ordered.withColumn("key", F.struct("plan", "part", F.coalesce("dist", F.lit(k + 1)).alias("dist"), "vid"))
    spent = _spent(ordered, ["plan", "part"], "key")
    return spent.select("plan", "part", "vid", "cost", (F.col("spent") + F.col("cost") <= budget * (1 + 1e-9)).alias("keep"))


def _spent(rows: DataFrame, groups: list[str], key: str) -> DataFrame:
    """``rows`` with the cost of what comes before them in their group, in the order of ``key`` (which begins with the group)."""
    sums = stage(running_sums(rows, key, "cost"), "sums")
    first = sums.groupBy(*groups).agg(F.min("__before").alias("__first"))
    return sums.join(F.broadcast(first), groups).withColumn("spent", F.col("__before") - F.col("__first")).drop("__before", "__first")  # a row a group


def grow_region(induced: DataFrame | InducedPaths, members: DataFrame, seed_vid: int, budget: float) -> DataFrame:
    """(vid, cost, keep): the region of one part, ``members`` (vid, cost), from one seed."""
    whole = members.select(F.lit(0).alias("part"), "vid", "cost")
    seed = whole.where(F.col("vid") == seed_vid).select(F.lit(0).alias("plan"), "part", "vid")
    return grow_regions(induced, whole, seed, budget).select("vid", "cost", "keep")


@dataclass
class Plan:
    number: int
    moved: int
    cut: int
    factor: float


def propose(induced: DataFrame | InducedPaths, parts: DataFrame, costs: DataFrame, per: dict[int, float], plans: int, threshold: float) -> DataFrame | None:
    """(plan, vid, to): the moves of every plan, none if no part is over the threshold.

    Every overloaded part keeps a region within the mean cost. Of what is left
    the costliest go first, up to the part's excess, and fill the room of the
    light parts, the emptiest first: both are running sums over ranges, so no
    list of candidates is ever in one place.
    """
    mean = sum(per.values()) / max(1, len(per))
    over = {p: c - mean for p, c in per.items() if mean and c > threshold * mean}
    if not over:
        return None
    spark = parts.sparkSession
    excess = spark.createDataFrame([(p, float(x), float(per[p] - min(per.values()))) for p, x in over.items()], "part long, excess double, largest double")  # a row a part
    mine = parts.join(F.broadcast(excess.select("part")), "part").join(costs.select(F.col("root").alias("vid"), "cost"), "vid", "left")
    members = stage(mine.select("part", "vid", F.coalesce("cost", F.lit(0.0)).alias("cost")), "members")
    each = members.select("part", "vid", F.explode(F.sequence(F.lit(0), F.lit(plans - 1))).alias("plan"))
    seeds = each.groupBy("plan", "part").agg(F.min_by("vid", F.struct(draw(F.col("vid"), F.lit("plan"), F.col("plan")), "vid")).alias("vid"))
    rest = grow_regions(induced, members, seeds, mean).where("not keep and cost > 0").join(F.broadcast(excess), "part").where(F.col("cost") < F.col("largest"))
    falling = [(-F.col("cost")).alias("falling"), "vid"]
    out = _spent(rest.withColumn("key", F.struct("plan", "part", *falling)), ["plan", "part"], "key").where(F.col("spent") < F.col("excess")).drop("spent", "key")
    out = _spent(out.withColumn("key", F.struct("plan", *falling)), ["plan"], "key")
    rooms, upto = [], 0.0
    for c, q in sorted((c, q) for q, c in per.items() if c < mean):
        rooms.append((q, upto, upto + mean - c))
        upto += mean - c
    room = spark.createDataFrame(rooms, "to long, lo double, hi double")  # a row a part
    return stage(out.join(F.broadcast(room), (F.col("spent") >= F.col("lo")) & (F.col("spent") < F.col("hi"))).select("plan", "vid", "to"), "moves")


def rebalance(induced: DataFrame | InducedPaths, parts: DataFrame, costs: DataFrame, plans: int = PLANS, threshold: float = THRESHOLD) -> tuple[DataFrame, list[Plan]]:
    """New (vid, part) and the plans looked at: of those that make the heaviest part lighter, the one that cuts fewest edges."""
    per = {r["part"]: r["cost"] for r in balance_factor(costs, parts).collect()}  # a row for each part
    moves = propose(induced, parts, costs, per, plans, threshold)
    if moves is None:
        return parts, []
    mean = sum(per.values()) / len(per)
    every = parts.select("vid", "part", F.explode(F.sequence(F.lit(0), F.lit(plans - 1))).alias("plan")).join(moves, ["plan", "vid"], "left")
    every = stage(every.select("plan", "vid", F.coalesce("to", "part").alias("part")), "plans")
    cuts = _plan_cuts(induced, every)
    loads = every.join(costs.select(F.col("root").alias("vid"), "cost"), "vid").groupBy("plan", "part").agg(F.sum("cost").alias("c")).groupBy("plan").agg((F.max("c") / mean).alias("factor"))
    counts = moves.groupBy("plan").agg(F.count("*").alias("moved"))
    rows = loads.join(cuts, "plan", "left").join(counts, "plan", "left").orderBy("plan").collect()  # a row a plan
    looked = [Plan(r["plan"], r["moved"] or 0, r["cut"] or 0, r["factor"]) for r in rows]
    better = [x for x in looked if x.moved and x.factor < max(per.values()) / mean]
    if not better:
        return parts, looked
    best = min(better, key=lambda x: (x.cut, x.factor, x.number))
    return every.where(F.col("plan") == best.number).select("vid", "part"), looked


def apply_moves(parts: DataFrame, moves: list[tuple[int, int, int]]) -> DataFrame:
    """``parts`` after a given list of moves (vid, from, to)."""
    if not moves:
        return parts
    m = parts.sparkSession.createDataFrame([(v, t) for v, _, t in moves], "vid long, to long")
    return parts.join(m, "vid", "left").select("vid", F.coalesce("to", "part").alias("part"))


def place(df: DataFrame, parts: DataFrame, key: str, k: int) -> DataFrame:
    """``df`` with each row in the task of its key's part."""
    p = parts.select(F.col("vid").alias(key), F.col("part").alias("__part"))
    return df.join(p, key).repartitionById(k, F.col("__part").cast("int")).drop("__part")


def with_parts(pairs: DataFrame, parts: DataFrame) -> DataFrame:
    """(src, dst) pairs with sp and dp, the parts of both ends."""
    return pairs.join(parts.select(F.col("vid").alias("src"), F.col("part").alias("sp")), "src").join(parts.select(F.col("vid").alias("dst"), F.col("part").alias("dp")), "dst")


def fold_partial(pairs: DataFrame, features: DataFrame, parts: DataFrame, fold: Fold, d: int) -> DataFrame:
    """(vid, x): vectors are combined for each (source part, destination) before they are sent, then for each destination."""
    if fold.kind not in ("sum", "max", "min"):
        raise ValueError("only folds that are their own merge are combined before sending")
    rows = with_parts(pairs, parts).join(features.select(F.col("vid").alias("src"), "x"), "src")
    sent = fold_groups(rows, ["sp", "dst"], fold, d)
    return fold_groups(sent.withColumnRenamed("dst", "vid"), ["vid"], fold, d)


def fold_remote_raw(pairs: DataFrame, features: DataFrame, parts: DataFrame, fold: Fold, d: int, k: int) -> DataFrame:
    """(vid, x): every source vector is sent as it is to the part of its destination and folded there."""
    rows = with_parts(pairs, parts).join(features.select(F.col("vid").alias("src"), "x"), "src")
    there = rows.repartitionById(k, F.col("dp").cast("int")).withColumnRenamed("dst", "vid")
    return fold_groups(there, ["vid"], fold, d)


def fold_batched(pairs: DataFrame, features: DataFrame, parts: DataFrame, d: int, decay: float = 0.5) -> DataFrame:
    """(vid, x) of the ordered fold: the vectors of one source part to one destination travel as one row."""
    rows = with_parts(pairs, parts).join(features.select(F.col("vid").alias("src"), "x"), "src")
    packed = rows.groupBy("sp", "dst").agg(F.collect_list(F.struct(F.col("src").alias("o"), "x")).alias("b"))
    joined = packed.groupBy("dst").agg(F.sort_array(F.flatten(F.collect_list("b"))).alias("g"))
    from hopfold.functions import vector as V

    step = F.aggregate("g", V.zeros(d), lambda acc, r: F.zip_with(acc, r["x"], lambda a, b: a * decay + b))
    return joined.select(F.col("dst").alias("vid"), step.alias("x"))


def message_counts(pairs: DataFrame, parts: DataFrame, d: int) -> DataFrame:
    """(kind, messages, vals): vectors between parts as they are, combined by source part, and those that stay local."""
    p = with_parts(pairs, parts)
    remote = p.where("sp <> dp")
    raw = remote.agg(F.count("*").alias("messages")).select(F.lit("raw").alias("kind"), "messages")
    combined = remote.select("sp", "dst").distinct().agg(F.count("*").alias("messages")).select(F.lit("combined").alias("kind"), "messages")
    local = p.where("sp = dp").agg(F.count("*").alias("messages")).select(F.lit("local").alias("kind"), "messages")
    return raw.unionByName(combined).unionByName(local).select("kind", "messages", (F.col("messages") * d).alias("vals"))
