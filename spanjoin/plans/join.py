"""The two-phase intersection join of cell relations.

Preparation decomposes S by R's statistics, packs its bitmaps and stores heads and bodies. The join decomposes R on the
fly by S's statistics, finds hull candidates, lets the certainty tests decide pairs from heads alone, and opens bitmaps
only of what is left, the densest candidates of each open pair first, until it has a hit.

Cells are read once a side: their spans are written, and statistics and covers are made of those. R's cover is made once
and written beside the candidates, unpacked, since several steps read it; only S's is packed.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import certainty, grouping, refine, stats
from ..operators.cost import C_F, CostModel, Curve
from ..operators.spans import coalesce, normalise
from . import sliced
from .store import HEAD, discard, materialise, read_split, shared_path, write_split, written
from .tiles import hull_candidates

GROUPERS = ("cost", "gap", "hull", "black", "size", "error")


@dataclass(frozen=True)
class Config:
    grouper: str = "cost"
    max_gap: int | None = 32
    k: int = 8
    eps: float = 0.5
    packer: str = "gaplz"
    v: int = stats.V
    c_f: float = C_F
    overlap: str = "continuous"
    statistics: str = "exact"
    strategy: str = "tiled"
    hull: bool = True
    certainty: bool = True
    order_by_density: bool = True
    refine_on: str = "bitmap"
    max_container_bytes: int | None = 16 << 20
    curve: Curve | None = None
    block_bits: int | None = None

    def __post_init__(self) -> None:
        if self.grouper not in GROUPERS or self.refine_on not in ("bitmap", "spans"):
            raise ValueError(f"grouper {self.grouper!r}, refine_on {self.refine_on!r}")


#: Candidates that a wave opens for each pair, as multiples of the wave before; fewer open ones than SMALL make one wave.
WAVE, SMALL = 4, 1_000_000


def clean(cells: DataFrame) -> DataFrame:
    """``id`` and ``z``; a null or negative value anywhere is an error. Cells may repeat."""
    bad = cells.where("id is null or z is null or z < 0").limit(1).count()
    if bad:
        raise ValueError("ids and cell numbers must not be null, nor cell numbers negative")
    return cells.select(F.col("id").cast("bigint").alias("id"), F.col("z").cast("bigint").alias("z"))


def spans_of(side: DataFrame, config: Config, checked: bool) -> DataFrame:
    """Runs of a relation's cells. With ``lo`` and ``hi`` in place of ``z`` it has spans already, merged if they are ``checked``."""
    if "z" in side.columns:
        return coalesce(side if checked else clean(side), ("id",), config.block_bits)
    if checked:
        return side.select("id", "lo", "hi")
    if side.where("id is null or lo is null or hi is null or lo < 0 or hi < lo").limit(1).count():
        raise ValueError("ids and cell numbers must not be null, nor cell numbers negative, nor spans end before they start")
    return normalise(side.select(*[F.col(c).cast("bigint").alias(c) for c in ("id", "lo", "hi")]), ("id",))


def group(spans: DataFrame, config: Config, q: list[int] | None) -> DataFrame:
    """Containers with spans by the configured grouper; ``q`` are the partner's quantiles. ``max_container_bytes`` bounds each."""
    spans = spans.withColumn("cls", F.lit(0)) if "cls" not in spans.columns else spans
    keys, most = ("cls", "id"), config.max_container_bytes
    if config.grouper == "cost":
        model = CostModel.of(q or [], config.packer, config.c_f, config.overlap, config.curve)
        return grouping.cost_group(spans, {0: model, 1: model}, keys, True, most)
    if config.grouper == "error":
        return grouping.error_bound(spans, config.eps, keys, True, most)
    if config.grouper == "gap":
        found = grouping.gap_group(spans, config.max_gap, keys, True)
    elif config.grouper == "size":
        found = grouping.size_bound(spans, config.k, keys, True)
    else:
        found = (grouping.hull_group if config.grouper == "hull" else grouping.black_group)(spans, keys, True)
    if most is None or not _passes(spans, most):
        return found
    return grouping.capped(found, most, keys)


def _passes(spans: DataFrame, most: int) -> bool:
    """Whether any object's hull is longer than ``most`` bytes; else no container can be."""
    hulls = spans.groupBy("cls", "id").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))
    return not hulls.where((F.shiftright("hi", 3) - F.shiftright("lo", 3)) >= most).limit(1).isEmpty()


@dataclass
class Prepared:
    """A stored relation: heads, packed bodies, its spans' statistics and the settings it was made with."""

    head: DataFrame
    body: DataFrame
    q: list[int]
    config: Config
    path: str


def prepare(s: DataFrame, stats_of: list[int], config: Config, path: str | None = None, checked: bool = False) -> Prepared:
    """Decompose S by R's quantiles, pack and store."""
    spans, used = written(spans_of(s, config, checked), "inner-spans")
    made = prepare_spans(spans, stats_of, config, path)
    discard(used)
    return made


def prepare_spans(spans: DataFrame, stats_of: list[int], config: Config, path: str | None = None) -> Prepared:
    path = path or shared_path(spans.sparkSession, "prepared")
    nested, used = written(group(spans, config, stats_of).drop("cls"), "inner")
    write_split(nested, config.packer, path)
    discard(used)
    head, body = read_split(spans.sparkSession, path)
    return Prepared(head, body, stats.quantile_array(spans, v=config.v, mode=config.statistics), config, path)


def cover_outer(r: DataFrame, stats_of: list[int], config: Config, checked: bool = False) -> DataFrame:
    """R's containers with spans, neither stored nor packed."""
    return group(spans_of(r, config, checked), config, stats_of)


def decided_pairs(candidates: DataFrame) -> DataFrame:
    r, s = certainty.head("r_"), certainty.head("s_")
    return candidates.where(certainty.decide(r, s)).select("r_id", "s_id").distinct()


def density_rank(candidates: DataFrame) -> DataFrame:
    """``turn``: 1 for the candidate of each pair whose containers are densest together."""
    order = Window.partitionBy("r_id", "s_id").orderBy(F.desc(F.col("r_density") * F.col("s_density")), "r_seq", "s_seq")
    return candidates.withColumn("turn", F.row_number().over(order))


def best_densities(candidates: DataFrame) -> DataFrame:
    """``best``: the density of each pair's candidate with ``turn`` 1, summed up before anything is dealt by pair."""
    return candidates.groupBy("r_id", "s_id").agg(F.max(F.col("r_density") * F.col("s_density")).alias("best"))


def first_candidates(candidates: DataFrame) -> DataFrame:
    """The one with ``turn`` 1 of each pair, without sorting the others."""
    best = F.struct(F.col("r_density") * F.col("s_density"), -F.col("r_seq"), -F.col("s_seq"))
    return candidates.groupBy("r_id", "s_id").agg(F.max_by(F.struct("r_seq", "s_seq", "s_lo", "s_hi"), best).alias("c")).select("r_id", "s_id", "c.*")


def _opened_spans(candidates: DataFrame, outer: DataFrame, inner_spans: DataFrame) -> DataFrame:
    ours = outer.select(F.col("id").alias("r_id"), F.col("seq").alias("r_seq"), F.col("spans").alias("r_spans"))
    theirs = inner_spans.select(F.col("id").alias("s_id"), F.col("seq").alias("s_seq"), F.col("spans").alias("s_spans"))
    return refine.refine_spans(candidates.select("r_id", "r_seq", "s_id", "s_seq").join(ours, ["r_id", "r_seq"]).join(theirs, ["s_id", "s_seq"]))


@dataclass
class Run:
    """A join in progress; each part is a DataFrame that can be looked at by itself."""

    candidates: DataFrame
    decided: DataFrame
    open: DataFrame
    hits: DataFrame
    pairs: DataFrame
    outer: DataFrame
    inner: Prepared
    waves: int = 0
    used: list[str] = field(default_factory=list)

    def close(self) -> None:
        """Delete the tables that the parts are read from."""
        discard(*self.used)


@dataclass
class Covers:
    """R's containers with spans, and S's; ``nested``: S's with spans, if those are refined on."""

    outer: DataFrame
    inner: Prepared
    nested: DataFrame | None
    used: list[str]

    def stored(self) -> tuple[DataFrame, DataFrame | None]:
        return (self.inner.head, self.inner.body) if self.nested is None else (self.nested, None)


def covered(r: DataFrame, s: DataFrame | Prepared, config: Config, checked: bool = False) -> Covers:
    """Both sides' containers; S's stored and packed, unless it is refined on spans."""
    used: list[str] = []

    def kept(df: DataFrame, label: str) -> DataFrame:
        found, path = written(df, label)
        used.append(path)
        return found

    def done(path: str) -> None:
        used.remove(path)
        discard(path)

    spans_r = kept(spans_of(r, config, checked), "outer-spans")
    path_r = used[-1]
    cost = config.grouper == "cost"
    q_r = stats.quantile_array(spans_r, v=config.v, mode=config.statistics) if cost else []
    nested_s = None
    if isinstance(s, Prepared):
        inner = s
    else:
        spans_s = kept(spans_of(s, config, checked), "inner-spans")
        path_s = used[-1]
        if config.refine_on == "spans":
            nested_s = kept(group(spans_s, config, q_r).drop("cls"), "inner")
            q_s = stats.quantile_array(spans_s, v=config.v, mode=config.statistics) if cost or config.strategy == "range_partition" else []
            inner = Prepared(nested_s.select(*HEAD), nested_s.select("id", "seq"), q_s, config, "")
        else:
            inner = prepare_spans(spans_s, q_r, config)
            used.append(inner.path)
        done(path_s)
    outer = kept(group(spans_r, config, inner.q).drop("cls"), "outer")
    done(path_r)
    return Covers(outer, inner, nested_s, used)


def plan_join(r: DataFrame, s: DataFrame | Prepared, config: Config = Config(), checked: bool = False) -> Run:
    """Join R with S, or with S as prepared before. ``r`` and ``s`` have ``id`` and ``z``, or ``id``, ``lo`` and ``hi``."""
    covers = covered(r, s, config, checked)
    outer, inner, nested_s, used = covers.outer, covers.inner, covers.nested, covers.used

    def kept(df: DataFrame, label: str) -> DataFrame:
        found, path = written(df, label)
        used.append(path)
        return found

    heads = outer.select(*HEAD)
    if config.hull:
        candidates = hull_candidates(heads, inner.head, config.strategy, inner.q)
    else:
        candidates = heads.withColumnsRenamed({c: "r_" + c for c in HEAD}).crossJoin(inner.head.select(*HEAD).withColumnsRenamed({c: "s_" + c for c in HEAD}))
    candidates = kept(candidates, "candidates")
    run = refined(candidates, outer, inner, nested_s, config, kept)
    run.used += used
    return run


def refined(candidates: DataFrame, outer: DataFrame, inner: Prepared, nested_s: DataFrame | None, config: Config, kept) -> Run:
    """Decide candidates from heads, then open what is left in waves of falling density."""
    pair = ["r_id", "s_id"]
    decided = kept(decided_pairs(candidates), "decided") if config.certainty else candidates.select(*pair).limit(0)
    open_ = candidates.join(decided, pair, "left_anti") if config.certainty else candidates

    def opened(part: DataFrame) -> DataFrame:
        found = _opened_spans(part, outer, nested_s) if nested_s is not None else refine.refine_bitmaps(part, outer, inner.body)
        return found.distinct()

    if not config.order_by_density:
        hits = kept(opened(open_), "hits")
        return Run(candidates, decided, open_, hits, decided.unionByName(hits), outer, inner, 1)
    first = first_candidates(open_)
    hits = kept(opened(first), "hits")
    left = density_rank(open_.join(hits, pair, "left_anti")).where("turn > 1").select(*pair, "r_seq", "s_seq", "s_lo", "s_hi", "turn")
    left, waves, bound = kept(left, "open"), 1, 1
    counts = left.agg(F.count("*").alias("n"), F.max("turn").alias("last")).first()
    while counts.n:
        # few candidates aren't worth a wave of their own
        bound = counts.last if counts.n <= SMALL else bound * (WAVE + 1)
        found = kept(opened(left.where(F.col("turn") <= bound)), "hits")
        hits, waves = hits.unionByName(found), waves + 1
        if bound >= counts.last:
            break
        left = kept(left.where(F.col("turn") > bound).join(found, pair, "left_anti"), "open")
        counts = left.agg(F.count("*").alias("n"), F.max("turn").alias("last")).first()
    return Run(candidates, decided, open_, hits, decided.unionByName(hits), outer, inner, waves)


def intersect_join(r: DataFrame, s: DataFrame | Prepared, config: Config = Config(), checked: bool = False, **changes) -> DataFrame:
    """``r_id``, ``s_id`` of all objects that share a cell, from a table of their own; what led there is deleted. Both sides have ``id`` and ``z``, or spans.

    By the tiled strategy, filter and refinement are done together, in slices of the curve; else as ``plan_join`` says.
    """
    config = replace(config, **changes) if changes else config
    if config.hull and config.strategy == "tiled" and not (isinstance(s, Prepared) and config.refine_on == "spans"):
        covers = covered(r, s, config, checked)
        found, _ = written(sliced.partners(covers.outer, *covers.stored(), config.certainty, config.order_by_density), "pairs")
        discard(*covers.used)
        return sliced.pairs_of(found)
    run = plan_join(r, s, config, checked)
    pairs = materialise(run.pairs, "pairs")
    run.close()
    return pairs


def cell_join(r: DataFrame, s: DataFrame) -> DataFrame:
    """The baseline without intervals: an equi-join on cells."""
    return r.select(F.col("id").alias("r_id"), "z").join(s.select(F.col("id").alias("s_id"), "z"), "z").select("r_id", "s_id").distinct()
