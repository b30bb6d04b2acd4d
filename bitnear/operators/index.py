"""Layered indexes over distinct codes: shared bit patterns, aligned segments, prefixes.

All three are the same relational structure, so one search serves them:

* ``nodes(node_id, level, mask, value, freq)``: a bit pattern without the bits that the nodes above it hold, and how many
  codes pass through it;
* ``edges(parent_id, child_id, mask, value)``: links, with the child's pattern;
* ``roots(node_id, mask, value)``: where searches begin;
* ``leaves(code, id)``: which rows have a code; absent in a leafless index;
* ``walks(code, level, node_id, parent_id)``: the nodes of each code, the top one without a parent; what deletes go by.

Node ids are hashes of what a node is, so building in parts and merging, inserting and deleting are set operations.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from bitnear.functions.codes import common_pattern, full_mask, gray_rank, lit, order_key, residual, segment_mask, unsigned_key
from bitnear.sources.staging import staged


#: Bytes of a counted frame that a search may broadcast.
SEND_BYTES = 64 << 20
#: Codes that one range of the Gray order holds; one task sorts a range.
CODES_PER_PART = 100_000
#: Top patterns below which no further level is built.
MOST_ROOTS = 64


@dataclass(frozen=True)
class CodeIndex:
    kind: str
    bits: int
    depth: int
    nodes: DataFrame
    edges: DataFrame
    roots: DataFrame
    codes: DataFrame
    leaves: DataFrame | None
    windows: DataFrame | None = None
    walks: DataFrame | None = None
    #: Rows by frame, once counted (see :meth:`ready`).
    sizes: dict[str, int] | None = None
    layout: str = "dag"

    @property
    def leafy(self) -> bool:
        return self.leaves is not None

    def without_leaves(self) -> "CodeIndex":
        return replace(self, leaves=None)

    def cached(self) -> "CodeIndex":
        """The index kept by the executors, on disk where memory ends; lost parts are computed again from lineage."""
        kept = {f: getattr(self, f).cache() for f in ("nodes", "edges", "roots", "codes", "leaves", "walks") if getattr(self, f) is not None}
        return replace(self, **kept)

    def ready(self) -> "CodeIndex":
        """Roots, edges and codes written and counted: searches then know which frames are small enough to send."""
        kept = {f: staged(getattr(self, f), f) for f in ("roots", "edges", "codes")}
        return replace(self, **kept, sizes={f: frame.count() for f, frame in kept.items()})

    def small(self, frame: str, cap: int | None = None) -> bool:
        """Whether a counted frame of four longs a row lies below the bound of what may be sent."""
        return self.sizes is not None and 32 * self.sizes[frame] <= (SEND_BYTES if cap is None else cap)


def distinct_codes(rows: DataFrame) -> DataFrame:
    """Codes without repetition: rows which share a code share all of the search."""
    return rows.where("code is not null").select("code").distinct()


def _node_id(kind: str, level: Column | int, mask: Column | str, value: Column | str) -> Column:
    level = F.lit(level) if isinstance(level, int) else level
    return F.xxhash64(F.lit(kind), level.cast("int"), mask, value)


def suggest_window(n: int, bits: int) -> int:
    """2^ceil(L/2) for dense code sets, 2^ceil(L/4) for sparse ones; never more than half of the codes, at least 2."""
    dense = n > 3 << max(0, bits - 2)
    return max(2, min(1 << -(-bits // (2 if dense else 4)), n // 2))


# --- pattern index


def with_parents(items: DataFrame, window: int, step: int) -> DataFrame:
    """``part, rn, pos, mask, value`` rows with the pattern ``pmask, pvalue`` of the window which is their parent.

    With ``step`` < ``window`` windows overlap; a row keeps the one it shares most bits with, the first among equals.
    """
    if step == window:
        win = F.floor((F.col("rn") - 1) / window).cast("long")
        own_window = Window.partitionBy("part", "win")  # a few rows each; hashed by part already
        parts = {"every": F.bit_and("mask"), "low": F.bit_and("value"), "high": F.bit_or("value")}
        placed = items.withColumn("win", win).withColumns({k: f.over(own_window) for k, f in parts.items()})
        pmask = F.col("every").bitwiseAND(F.bitwise_not(F.col("low").bitwiseXOR(F.col("high"))))
        return placed.withColumn("pmask", pmask).withColumn("pvalue", F.col("low").bitwiseAND(F.col("pmask"))).drop(*parts)
    last = F.floor((F.col("rn") - 1) / step).cast("long")
    first = F.greatest(F.lit(0).cast("long"), F.ceil((F.col("rn") - window) / step).cast("long"))
    placed = items.withColumn("win", F.explode(F.sequence(first, last)))
    pmask, pvalue = common_pattern("mask", "value")
    shared = placed.groupBy("part", "win").agg(pmask.alias("pmask"), pvalue.alias("pvalue"))
    own = Window.partitionBy("part", "rn").orderBy(F.desc(F.bit_count("pmask")), "win")
    return placed.join(shared, ["part", "win"]).withColumn("nth", F.row_number().over(own)).where("nth = 1").drop("nth")


def build_pattern(rows: DataFrame, bits: int, window: int = 8, step: int | None = None, max_depth: int = 2, order: str = "gray_rank", leafy: bool = True, layout: str = "dag", part: Column | None = None, keep: bool = False) -> CodeIndex:
    """Bottom-up build over codes sorted in Gray order.

    A window of ``window`` neighbours gives their largest common pattern as parent; children keep what is left; equal
    nodes of a level are one.  Parents are windowed in turn, ``max_depth`` times.  What shares nothing goes to the top.

    ``part`` assigns codes to ranges of the order that are built apart (see :mod:`bitnear.plans.partition`); without it
    one range holds everything, for inputs that one task can sort.  Equal nodes of different ranges have the same id,
    so the union over ranges, made distinct, is the merged index.  ``keep`` writes each level to the shared folder,
    so that plans stay small however many levels there are.
    """
    step = window if step is None else step
    if window < 2 or step < 1:
        raise ValueError("windows have two slots or more, and move")
    if step > window:
        raise ValueError("a step over the window would leave codes out")
    if max_depth < 1 or layout not in ("dag", "tree"):
        raise ValueError("depth is 1 or more, layout dag or tree")
    codes = distinct_codes(rows)
    full = lit(full_mask(bits))
    items = codes.select((part if part is not None else F.lit(0)).cast("long").alias("part"), order_key("code", order).alias("pos"), full.alias("mask"), F.col("code").alias("value"), F.lit(1).cast("long").alias("n"))
    chain, walks = None, []
    by_order = Window.partitionBy("part").orderBy("pos", "mask", "value")
    nodes, edges, roots, windows = [], [], [], []
    for level in range(max_depth):
        placed = with_parents(items.withColumn("rn", F.row_number().over(by_order)), window, step)
        windows.append(placed.select(F.lit(level).alias("level"), "part", "win", "pmask", "pvalue").distinct())
        rest_mask, rest_value = residual("mask", "value", "pmask")
        own = placed.select("part", "win", "pos", "mask", "value", "n", "pmask", "pvalue", rest_mask.alias("rmask"), rest_value.alias("rvalue"))
        alone = F.col("pmask") == 0
        own = own.withColumn("item_id", _node_id(layout, level, "mask", "value") if layout == "tree" else _node_id(layout, level, "rmask", "rvalue"))
        own = staged(own, "level") if keep else own
        nodes.append(own.groupBy("item_id", "rmask", "rvalue").agg(F.sum("n").alias("freq")).select(F.col("item_id").alias("node_id"), F.lit(level).alias("level"), F.col("rmask").alias("mask"), F.col("rvalue").alias("value"), "freq"))
        chain = _climbed(chain, own, level, walks)
        roots.append(own.where(alone).select("item_id", "rmask", "rvalue"))
        edges.append(own.where(~alone).select(F.lit(level).alias("level"), F.col("pmask").alias("up_mask"), F.col("pvalue").alias("up_value"), F.col("item_id").alias("child_id"), F.col("rmask").alias("mask"), F.col("rvalue").alias("value")).distinct())
        items = own.where(~alone).groupBy("part", F.col("pmask").alias("mask"), F.col("pvalue").alias("value")).agg(F.min("pos").alias("pos"), F.sum("n").alias("n"))
        links = own.select(F.lit(level).alias("of"), "mask", "value", "item_id").distinct()
        if level:
            edges[level - 1] = _resolved(edges[level - 1], links)
    top_id = _node_id(layout, max_depth, "mask", "value")
    top = items.select(top_id.alias("item_id"), "mask", "value").distinct()
    edges[-1] = _resolved(edges[-1], top)
    walks.append(chain.where("pmask != 0").select("code", F.lit(max_depth - 1).alias("level"), "node_id", _node_id(layout, max_depth, "pmask", "pvalue").alias("parent_id")))
    walks.append(chain.where("pmask = 0").select("code", F.lit(max_depth - 1).alias("level"), "node_id", F.lit(None).cast("long").alias("parent_id")))
    walks.append(chain.where("pmask != 0").select("code", F.lit(max_depth).alias("level"), _node_id(layout, max_depth, "pmask", "pvalue").alias("node_id"), F.lit(None).cast("long").alias("parent_id")))
    nodes.append(items.groupBy("mask", "value").agg(F.sum("n").alias("freq")).select(top_id.alias("node_id"), F.lit(max_depth).alias("level"), "mask", "value", "freq"))
    roots.append(top.select("item_id", F.col("mask").alias("rmask"), F.col("value").alias("rvalue")))

    return CodeIndex(
        "pattern", bits, max_depth + 1, union(nodes), union(edges).distinct(), union(roots).distinct().toDF("node_id", "mask", "value"), codes,
        rows.where("code is not null").select("code", "id") if leafy else None, union(windows), union(walks), layout=layout,
    )


def union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for frame in frames[1:]:
        out = out.unionByName(frame)
    return out


def _climbed(chain: DataFrame | None, own: DataFrame, level: int, walks: list[DataFrame]) -> DataFrame:
    """Codes with their node at this level and the whole pattern of its parent; walks of the level below are closed."""
    up = own.select("part", "mask", "value", F.col("item_id").alias("node_id"), "pmask", "pvalue")
    if chain is None:
        return up.select("part", F.col("value").alias("code"), "node_id", "pmask", "pvalue")
    below = chain.select("part", "code", F.col("node_id").alias("child_id"), F.col("pmask").alias("mask"), F.col("pvalue").alias("value"))
    met = below.join(up, ["part", "mask", "value"], "left")
    walks.append(met.select("code", F.lit(level - 1).alias("level"), F.col("child_id").alias("node_id"), F.col("node_id").alias("parent_id")))
    return met.where("node_id is not null").select("part", "code", "node_id", "pmask", "pvalue")


def depth_for(n: int, window: int, most_roots: int = MOST_ROOTS) -> int:
    """Levels after which n codes leave at most ``most_roots`` patterns, one at least."""
    depth, left = 1, -(-n // window)
    while left > most_roots:
        depth, left = depth + 1, -(-left // window)
    return depth


def build_index(rows: DataFrame, bits: int, window: int | None = None, max_depth: int | None = None, leafy: bool = True, **options: object) -> CodeIndex:
    """The pattern index of any number of rows: window and depth by the count of distinct codes, ranges by pivots.

    No task sorts more than about ``CODES_PER_PART`` codes; pivots come from a sample of bounded size.  ``options`` are
    those of :func:`build_pattern`.
    """
    from bitnear.plans.partition import gray_pivots, part_of, sample_rows

    rows = staged(rows.where("code is not null").select(*[c for c in ("id", "code") if c in rows.columns]), "codes")  # encoded once
    codes = distinct_codes(rows)
    n = codes.count()
    window = window or 8
    parts, part = -(-n // CODES_PER_PART), None
    if parts > 1:
        pivots = gray_pivots(sample_rows(codes, "code", 64 * parts, "pivots"), parts)
        part = part_of(unsigned_key(gray_rank("code")), pivots)
    depth = max_depth or depth_for(n, window)
    return build_pattern(rows, bits, window=window, max_depth=depth, leafy=leafy, part=part, keep=depth > 2 or parts > 1, **options)


def _resolved(edges: DataFrame, items: DataFrame) -> DataFrame:
    """Edges whose parents, known by their whole pattern, get the node id that the next round gave them."""
    up = items.select(F.col("mask").alias("up_mask"), F.col("value").alias("up_value"), F.col("item_id").alias("parent_id"))
    return edges.join(up, ["up_mask", "up_value"]).select("parent_id", "child_id", "mask", "value").distinct()


def merge_indexes(indexes: list[CodeIndex]) -> CodeIndex:
    """One index from indexes of parts: equal patterns become one node, links and walks are kept once.

    A node's frequency counts each code once, also where several parts have the code on the same walk.
    """
    first = indexes[0]
    patterns = union([i.nodes for i in indexes]).groupBy("node_id").agg(F.first("level").alias("level"), F.first("mask").alias("mask"), F.first("value").alias("value"))
    walks = union([i.walks for i in indexes]).distinct()
    nodes = patterns.join(passing(walks), "node_id").select("node_id", "level", "mask", "value", "freq")
    leaves = union([i.leaves for i in indexes]) if all(i.leafy for i in indexes) else None
    return CodeIndex(
        first.kind, first.bits, max(i.depth for i in indexes), nodes, union([i.edges for i in indexes]).distinct(), union([i.roots for i in indexes]).distinct(),
        union([i.codes for i in indexes]).distinct(), leaves, walks=walks, layout=first.layout,
    )


def passing(walks: DataFrame) -> DataFrame:
    """``node_id, freq``: codes through each node."""
    return walks.select("code", "node_id").distinct().groupBy("node_id").agg(F.count(F.lit(1)).alias("freq"))


def without_codes(index: CodeIndex, dead: DataFrame) -> CodeIndex:
    """The index without the codes ``(code)``: counts along their walks fall, and what falls to 0 goes.

    Only nodes on the walks of dead codes are looked at; the others keep their rows as they are.
    """
    dead = dead.select("code").distinct()
    gone = index.walks.join(dead, "code", "left_semi")
    live = index.walks.join(dead, "code", "left_anti")
    fall = gone.select("code", "node_id").distinct().groupBy("node_id").agg(F.count(F.lit(1)).alias("fall"))
    nodes = index.nodes.join(fall, "node_id", "left").withColumn("freq", F.col("freq") - F.coalesce("fall", F.lit(0))).where("freq > 0").drop("fall")
    touched = gone.where("parent_id is not null").select("parent_id", F.col("node_id").alias("child_id")).distinct()
    still = live.where("parent_id is not null").select("parent_id", F.col("node_id").alias("child_id")).join(touched, ["parent_id", "child_id"], "left_semi").distinct()
    lost = touched.join(still, ["parent_id", "child_id"], "left_anti")
    tops = gone.where("parent_id is null").select("node_id").distinct()
    lost_tops = tops.join(live.where("parent_id is null"), "node_id", "left_anti")
    return replace(
        index, nodes=nodes, edges=index.edges.join(lost, ["parent_id", "child_id"], "left_anti").select(*index.edges.columns), roots=index.roots.join(lost_tops, "node_id", "left_anti"),
        codes=index.codes.join(dead, "code", "left_anti"), leaves=index.leaves.join(dead, "code", "left_anti") if index.leafy else None, walks=live, sizes=None,
    )


def with_rows(index: CodeIndex, rows: DataFrame) -> tuple[CodeIndex, DataFrame]:
    """The pattern index with the rows ``(id, code)`` that find a place in it, and the rows that don't.

    A known code gets another leaf.  A new one goes below the bottom pattern that it matches with the most bits, the
    least node among equals; counts along its walk rise.  A code which matches no pattern finds no place.
    """
    if index.kind != "pattern":
        raise ValueError("only the pattern index grows by walks; build the others anew")
    rows = rows.where("code is not null").select("id", "code")
    new = rows.join(index.codes, "code", "left_anti").select("code").distinct()
    inner = index.edges.join(index.nodes.where("level > 0").select(F.col("node_id").alias("child_id")), "child_id", "left_semi")
    inner = inner.select("parent_id", "child_id", F.col("mask").alias("c_mask"), F.col("value").alias("c_value"))
    tops = index.roots.join(index.nodes.where("level > 0").select("node_id"), "node_id", "left_semi")
    fits = F.col("code").bitwiseXOR(F.col("value")).bitwiseAND(F.col("mask")) == 0
    front = new.join(tops, fits).select("code", "node_id", "mask", F.array("node_id").alias("path"))
    found = front
    for _ in range(index.depth - 2):
        met = front.join(inner, F.col("node_id") == F.col("parent_id"))
        met = met.where((F.col("mask").bitwiseAND(F.col("c_mask")) == 0) & (F.col("code").bitwiseXOR(F.col("c_value")).bitwiseAND(F.col("c_mask")) == 0))
        front = met.select("code", F.col("child_id").alias("node_id"), F.col("mask").bitwiseOR(F.col("c_mask")).alias("mask"), F.concat("path", F.array("child_id")).alias("path"))
        found = found.unionByName(front)
    parents = found.join(index.nodes.where("level = 1").select("node_id"), "node_id", "left_semi")
    best = parents.groupBy("code").agg(F.min(F.struct((-F.bit_count("mask")).alias("shared"), "node_id", "path", "mask")).alias("x")).select("code", "x.path", "x.mask")
    full = lit(full_mask(index.bits))
    rest = full.bitwiseAND(F.bitwise_not(F.col("mask")))
    placed = best.select("code", "path", rest.alias("mask"), F.col("code").bitwiseAND(rest).alias("value"))
    own = _node_id(index.layout, 0, full, F.col("code")) if index.layout == "tree" else _node_id(index.layout, 0, "mask", "value")
    placed = staged(placed.withColumn("node_id", own), "placed")  # read by every frame below
    chain = F.concat("path", F.array("node_id"))
    steps = placed.select("code", F.posexplode(chain).alias("at", "node_id"), F.size("path").alias("top"), chain.alias("chain"))
    walks = steps.select("code", (F.col("top") - F.col("at")).alias("level"), "node_id", F.when(F.col("at") > 0, F.expr("chain[at - 1]")).alias("parent_id"))
    rise = passing(walks).withColumnRenamed("freq", "rise")
    fresh = placed.select("node_id", F.lit(0).alias("level"), "mask", "value").distinct().join(index.nodes.select("node_id"), "node_id", "left_anti").withColumn("freq", F.lit(0).cast("long"))
    nodes = index.nodes.unionByName(fresh).join(rise, "node_id", "left").withColumn("freq", F.col("freq") + F.coalesce("rise", F.lit(0))).drop("rise")
    links = placed.select(F.element_at("path", -1).alias("parent_id"), F.col("node_id").alias("child_id"), "mask", "value").distinct()
    codes = index.codes.unionByName(placed.select("code"))
    taken = rows.join(codes, "code", "left_semi")
    grown = replace(
        index, nodes=nodes, edges=index.edges.unionByName(links).distinct(), codes=codes, leaves=index.leaves.unionByName(taken.select("code", "id")) if index.leafy else None,
        walks=index.walks.unionByName(walks), sizes=None,
    )
    return grown, rows.join(codes, "code", "left_anti").select("id", "code")


def kept_apart(index: CodeIndex) -> CodeIndex:
    """All frames written to the shared folder and read again."""
    frames = ("nodes", "edges", "roots", "codes", "leaves", "walks")
    return replace(index, **{f: staged(getattr(index, f), f) for f in frames if getattr(index, f) is not None})


# --- segment index


def build_segment(rows: DataFrame, bits: int, width: int, leafy: bool = True) -> CodeIndex:
    """One layer per aligned segment of ``width`` bits (the last may be shorter); equal segments of a layer are one node."""
    if not 1 <= width <= bits:
        raise ValueError("a segment has 1 to all bits")
    codes = distinct_codes(rows)
    layers = -(-bits // width)
    masks = [segment_mask(k, width, bits) for k in range(layers)]

    def layer(k: int) -> tuple[Column, Column, Column]:
        value = F.col("code").bitwiseAND(lit(masks[k]))
        return _node_id("segment", layers - 1 - k, lit(masks[k]), value), lit(masks[k]), value

    steps = F.array(*[F.struct(F.lit(layers - 1 - k).alias("level"), layer(k)[0].alias("node_id"), layer(k)[1].alias("mask"), layer(k)[2].alias("value")) for k in range(layers)])
    nodes = codes.select(F.explode(steps).alias("s")).select("s.*").groupBy("node_id", "level", "mask", "value").agg(F.count(F.lit(1)).alias("freq"))
    pairs = F.array(*[F.struct(layer(k)[0].alias("parent_id"), layer(k + 1)[0].alias("child_id"), layer(k + 1)[1].alias("mask"), layer(k + 1)[2].alias("value")) for k in range(layers - 1)])
    edges = codes.select(F.explode(pairs).alias("s")).select("s.*").distinct() if layers > 1 else nodes.select(F.col("node_id").alias("parent_id"), F.col("node_id").alias("child_id"), "mask", "value").where("false")
    node_id, mask, value = layer(0)
    roots = codes.select(node_id.alias("node_id"), mask.alias("mask"), value.alias("value")).distinct()
    own = F.array(*[F.struct(F.lit(layers - 1 - k).alias("level"), layer(k)[0].alias("node_id"), (layer(k - 1)[0] if k else F.lit(None).cast("long")).alias("parent_id")) for k in range(layers)])
    walks = codes.select("code", F.explode(own).alias("s")).select("code", "s.*")
    return CodeIndex("segment", bits, layers, nodes.select("node_id", "level", "mask", "value", "freq"), edges, roots, codes, rows.where("code is not null").select("code", "id") if leafy else None, walks=walks)


# --- prefix trie


def build_trie(rows: DataFrame, bits: int, stride: int = 1, leafy: bool = True) -> CodeIndex:
    """Prefix tree without unary chains: a prefix is a node where the next ``stride`` bits differ among its codes.

    Prefixes are grouped, not sorted: every code offers its prefixes, and those that branch stay.  ``stride`` 1 is the
    path-compressed binary tree; wider strides are flatter.
    """
    codes = distinct_codes(rows)
    lengths = list(range(0, bits, stride))

    def prefix_mask(n: int) -> int:
        return full_mask(bits) & ~full_mask(bits - n) if n < bits and n else (0 if n == 0 else full_mask(bits))

    offers = F.array(*[
        F.struct(F.lit(n).alias("len"), lit(prefix_mask(n)).alias("pm"), F.col("code").bitwiseAND(lit(prefix_mask(n))).alias("pv"), F.col("code").bitwiseAND(lit(prefix_mask(min(bits, n + stride)) & ~prefix_mask(n))).alias("nxt"))
        for n in lengths
    ])
    offered = codes.select("code", F.explode(offers).alias("o")).select("code", "o.*")
    branching = offered.groupBy("len", "pm", "pv").agg(F.min("nxt").alias("a"), F.max("nxt").alias("b")).where("a != b").select("len", "pm", "pv")
    on_path = offered.join(branching, ["len", "pm", "pv"]).select("code", "len", "pm", "pv").unionByName(codes.select("code", F.lit(bits).alias("len"), lit(full_mask(bits)).alias("pm"), F.col("code").alias("pv")))
    path = Window.partitionBy("code").orderBy("len")
    steps = on_path.withColumn("up_len", F.lag("len").over(path)).withColumn("up_pm", F.lag("pm").over(path)).withColumn("up_pv", F.lag("pv").over(path)).withColumn("deep", F.row_number().over(path))
    mask = F.col("pm").bitwiseAND(F.bitwise_not(F.coalesce("up_pm", lit(0))))
    node_id = _node_id("trie", F.col("len"), F.col("pm"), F.col("pv"))
    parent_id = F.when(F.col("up_len").isNotNull(), _node_id("trie", F.col("up_len"), F.col("up_pm"), F.col("up_pv")))
    found = steps.select(node_id.alias("node_id"), parent_id.alias("parent_id"), F.col("deep").alias("level"), mask.alias("mask"), F.col("pv").bitwiseAND(mask).alias("value"))
    nodes = found.groupBy("node_id", "parent_id", "level", "mask", "value").agg(F.count(F.lit(1)).alias("freq"))
    edges = nodes.where("parent_id is not null").select("parent_id", F.col("node_id").alias("child_id"), "mask", "value")
    roots = nodes.where("parent_id is null").select("node_id", "mask", "value")
    depth = nodes.agg(F.max("level")).first()[0] or 1
    walks = steps.select("code", F.col("deep").alias("level"), node_id.alias("node_id"), parent_id.alias("parent_id"))
    return CodeIndex("trie", bits, int(depth), nodes.select("node_id", "level", "mask", "value", "freq"), edges, roots, codes, rows.where("code is not null").select("code", "id") if leafy else None, walks=walks)
