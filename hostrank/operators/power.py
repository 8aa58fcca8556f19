"""Stationary scores by the power method, over one graph or over many separate ones at once.

Edges are (scope, src, dst, p) inside a scope; a step pushes damped scores along them, measures what a scope lost (damping and
vertices without links alike) and gives it back through the teleport vector. All scopes advance together. A scope that fits
in a task is solved there in one exchange (``solve_blocks``), a larger one in steps over blocks of its vertices (``iterate``).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hostrank.options import RankOptions, replace
from hostrank.sources.shared import cut

SCORES = "scope string, id bigint, score double"


def transitions(edges: DataFrame, weight: str | None = None) -> DataFrame:
    """scope, src, dst, p from distinct edges: a source's links share its score evenly, or by weight."""
    w = F.lit(1.0) if weight is None else F.col(weight).cast("double")
    e = edges.select("scope", "src", "dst", w.alias("w"))
    out = e.groupBy("scope", "src").agg(F.sum("w").alias("all"))
    return e.join(out, ["scope", "src"]).select("scope", "src", "dst", (F.col("w") / F.col("all")).alias("p"))


def with_start(vertices: DataFrame, teleport: DataFrame | None = None, start: DataFrame | None = None) -> DataFrame:
    """scope, id, u (teleport, sums to 1), x (start, sums to 1). teleport, start: scope, id, value; ids they lack have 0."""
    base = vertices.select("scope", "id")
    n = base.groupBy("scope").agg(F.count("*").alias("n"))
    out = base.join(n, "scope").withColumn("u", 1.0 / F.col("n")).withColumn("x", 1.0 / F.col("n"))
    for name, given in (("u", teleport), ("x", start)):
        if given is not None:
            all_of = given.groupBy("scope").agg(F.sum("value").alias("all"))
            g = given.join(all_of, "scope").select("scope", "id", (F.col("value") / F.col("all")).alias("given"))
            out = out.join(g, ["scope", "id"], "left").withColumn(name, F.coalesce("given", F.lit(0.0))).drop("given")
    return out.drop("n")


def with_out(state: DataFrame, p: DataFrame) -> DataFrame:
    """state with ``out``: whether the vertex has links, so that what is lost can be told before a step is made."""
    return state.join(p.select("scope", F.col("src").alias("id"), F.lit(True).alias("out")).distinct(), ["scope", "id"], "left").withColumn("out", F.coalesce("out", F.lit(False)))


def step(state: DataFrame, p: DataFrame, damping: float) -> DataFrame:
    """state (scope, id, u, x, out) after one step; ``before`` keeps the old score. Partial sums shrink contributions before they move."""
    got = state.join(p, (state.scope == p.scope) & (state.id == p.src)).select(state.scope, F.col("dst").alias("id"), (F.col("x") * F.col("p") * damping).alias("y")).groupBy("scope", "id").agg(F.sum("y").alias("y"))
    lost = state.groupBy("scope").agg((F.sum("x") - damping * F.sum(F.when(F.col("out"), F.col("x")).otherwise(0.0))).alias("lost"))
    new = state.join(got, ["scope", "id"], "left").join(lost, "scope")
    return new.select("scope", "id", "u", (F.coalesce("y", F.lit(0.0)) + F.col("lost") * F.col("u")).alias("x"), "out", F.col("x").alias("before"))


def residuals(vertices: DataFrame, edges: DataFrame, steps: int, opts: RankOptions = RankOptions(), weight: str | None = None) -> DataFrame:
    """scope, iteration, residual: the L1 change of each scope in each of the first steps."""
    p = cut(transitions(edges, weight))
    state = cut(with_out(with_start(vertices), p))
    out = None
    for k in range(1, steps + 1):
        state = cut(step(state, p, opts.damping))
        row = state.groupBy("scope").agg(F.sum(F.abs(F.col("x") - F.col("before"))).alias("residual")).select("scope", F.lit(k).alias("iteration"), "residual")
        out = row if out is None else out.union(row)
        state = state.drop("before")
    return out


#: edges between two blocks of vertices, and vertices in a block, that one row holds
BLOCK_EDGES, BLOCK_VERTICES = 1_000_000, 4_000_000
#: vertices in all whose scores are sent to every task instead of being dealt out
TOLD_VERTICES = 8_000_000
BLOCKS = "scope string, block int, ids binary, u binary, x binary, weight binary, told binary, held double, passed double, change double"


def numbers(column, kind: str = "f8"):  # noqa: ANN001, ANN201
    """The numbers in the first row of a binary column."""
    import numpy as np

    return np.frombuffer(column[0].as_py(), kind)


def block_row(scope, block, ids, u, x, weight, damping: float, change: float):  # noqa: ANN001, ANN201
    """A block of vertices: what each has, what it tells along an edge of weight 1, and what all have, and pass on."""
    import numpy as np
    import pyarrow as pa

    told = np.divide(damping * x, weight, out=np.zeros(len(x)), where=weight > 0)
    b = lambda v: pa.array([v.tobytes()], pa.binary())
    return pa.table({"scope": pa.array([scope], pa.string()), "block": pa.array([block], pa.int32()), "ids": b(ids), "u": b(u), "x": b(x), "weight": b(weight), "told": b(told), "held": [float(x.sum())], "passed": [float(x[weight > 0].sum())], "change": pa.array([change], pa.float64())})


def in_blocks(vertices: DataFrame, edges: DataFrame, opts: RankOptions, weight: str | None = None) -> tuple[DataFrame, DataFrame]:
    """Blocks of vertices (scope, id, u, x), and the edges between each two of them in one row, as places in the blocks.

    Vertices are dealt by a hash of their ids, to so many blocks that the edges of two of them fit a row.
    """
    w = F.lit(1.0) if weight is None else F.col(weight).cast("double")
    e = edges.select("scope", "src", "dst", w.alias("w"))
    m = e.groupBy("scope").agg(F.count("*").alias("m"))
    most = F.greatest(F.lit(1), F.ceil(F.sqrt(F.coalesce("m", F.lit(0)) / BLOCK_EDGES)), F.ceil(F.col("n") / BLOCK_VERTICES))
    blocks = vertices.groupBy("scope").agg(F.count("*").alias("n")).join(m, "scope", "left").select("scope", most.alias("blocks"))
    out = e.groupBy("scope", F.col("src").alias("id")).agg(F.sum("w").alias("weight"))
    place = F.row_number().over(W.partitionBy("scope", "block").orderBy("id")) - 1
    v = vertices.join(blocks, "scope").withColumn("block", F.pmod(F.xxhash64("id"), "blocks").cast("int")).join(out, ["scope", "id"], "left")
    v = cut(v.select("scope", "id", "u", "x", F.coalesce("weight", F.lit(0.0)).alias("weight"), "block", place.alias("place")))

    def pack(key, t):  # noqa: ANN001, ANN202
        import numpy as np

        at = np.argsort(t.column("place").to_numpy())
        return block_row(*(k.as_py() for k in key), *(t.column(c).to_numpy()[at] for c in ("id", "u", "x", "weight")), opts.damping, None)

    def pack_edges(key, t):  # noqa: ANN001, ANN202
        import pyarrow as pa

        s, i, j = (k.as_py() for k in key)
        b = lambda c, kind: pa.array([t.column(c).to_numpy().astype(kind).tobytes()], pa.binary())
        return pa.table({"scope": pa.array([s], pa.string()), "i": pa.array([i], pa.int32()), "j": pa.array([j], pa.int32()), "src": b("s", "i4"), "dst": b("d", "i4"), "w": b("w", "f8") if weight else pa.array([None], pa.binary())})

    there = lambda c, block, at: v.select("scope", F.col("id").alias(c), F.col("block").alias(block), F.col("place").alias(at))
    placed = e.join(there("src", "i", "s"), ["scope", "src"]).join(there("dst", "j", "d"), ["scope", "dst"]).select("scope", "i", "j", "s", "d", *(["w"] if weight else []))
    links = placed.groupBy("scope", "i", "j").applyInArrow(pack_edges, "scope string, i int, j int, src binary, dst binary, w binary")
    return cut(v.groupBy("scope", "block").applyInArrow(pack, BLOCKS)), cut(links)


def block_step(state: DataFrame, links: DataFrame, damping: float, few: bool) -> DataFrame:
    """All blocks after one step: edges stay where they are, each pair of blocks makes one sum a target."""

    def push(batches):  # noqa: ANN001, ANN202
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            for r in range(batch.num_rows):
                row = batch.slice(r, 1)
                src, dst = numbers(row.column("src"), "i4"), numbers(row.column("dst"), "i4")
                y = numbers(row.column("told"))[src]
                if row.column("w")[0].is_valid:
                    y = y * numbers(row.column("w"))
                y = np.bincount(dst, y)
                at = np.flatnonzero(y).astype("i4")
                yield pa.record_batch([row.column("scope"), row.column("j"), pa.array([at.tobytes()], pa.binary()), pa.array([y[at].tobytes()], pa.binary())], names=["scope", "block", "at", "y"])

    def gather(v, got):  # noqa: ANN001, ANN202
        ids, u, x, weight = numbers(v.column("ids"), "i8"), *(numbers(v.column(c)) for c in ("u", "x", "weight"))
        new = v.column("lost")[0].as_py() * u
        for r in range(got.num_rows):
            row = got.slice(r, 1)
            new[numbers(row.column("at"), "i4")] += numbers(row.column("y"))
        return block_row(v.column("scope")[0].as_py(), v.column("block")[0].as_py(), ids, u, new, weight, damping, float(abs(new - x).sum()))

    told = state.select("scope", F.col("block").alias("i"), "told")
    pushed = links.join(F.broadcast(told) if few else told, ["scope", "i"]).select("scope", "j", "src", "dst", "w", "told").mapInArrow(push, "scope string, block int, at binary, y binary")
    lost = state.groupBy("scope").agg((F.sum("held") - damping * F.sum("passed")).alias("lost"))
    full = state.select("scope", "block", "ids", "u", "x", "weight").join(lost, "scope")
    return full.groupBy("scope", "block").cogroup(pushed.groupBy("scope", "block")).applyInArrow(gather, BLOCKS)


def iterate(vertices: DataFrame, edges: DataFrame, opts: RankOptions = RankOptions(), weight: str | None = None, teleport: DataFrame | None = None, start: DataFrame | None = None, trace: list | None = None) -> DataFrame:
    """scope, id, score by steps over blocks of vertices. Scopes whose change is under ``tol`` are frozen; each step is checkpointed.

    ``trace`` gets (iteration, largest L1 change of a scope).
    """
    state, links = in_blocks(with_start(vertices, teleport, start), edges, opts, weight)
    few = (state.agg(F.sum(F.length("ids"))).first()[0] or 0) <= 8 * TOLD_VERTICES
    done: DataFrame | None = None
    for k in range(1, (opts.fixed_iters or opts.max_iter) + 1):
        state = cut(block_step(state, links, opts.damping, few))
        if opts.fixed_iters and trace is None:
            continue
        change = state.groupBy("scope").agg(F.sum("change").alias("change"))
        top, least = (x or 0.0 for x in change.agg(F.max("change"), F.min("change")).first())
        if trace is not None:
            trace.append((k, top))
        if not opts.fixed_iters:
            if top < opts.tol:
                break
            if least < opts.tol:
                closed = cut(change.filter(F.col("change") < opts.tol).select("scope"))
                ended = cut(state.join(closed, "scope", "left_semi"))
                done = ended if done is None else done.union(ended)
                state = cut(state.join(closed, "scope", "left_anti"))
                links = cut(links.join(closed, "scope", "left_anti"))

    def unpack(batches):  # noqa: ANN001, ANN202
        import pyarrow as pa

        for batch in batches:
            for r in range(batch.num_rows):
                row = batch.slice(r, 1)
                ids = numbers(row.column("ids"), "i8")
                yield pa.record_batch([pa.array([row.column("scope")[0].as_py()] * len(ids), pa.string()), pa.array(ids), pa.array(numbers(row.column("x")))], names=["scope", "id", "score"])

    return (state if done is None else state.union(done)).select("scope", "ids", "x").mapInArrow(unpack, SCORES)


#: groups that scopes are dealt to: a group is one call, however many small scopes it has
SCOPE_GROUPS = 4096


def solve_blocks(vertices: DataFrame, edges: DataFrame, opts: RankOptions = RankOptions(), weight: str | None = None, teleport: DataFrame | None = None, start: DataFrame | None = None) -> DataFrame:
    """The same for scopes that fit in a task: one exchange by scope, the whole loop inside it, for many small scopes at once.

    Vertices and what is given for them come in one frame, so that nothing is joined or summed before.
    """
    even = [teleport is None, start is None]

    def solve(rows, e):  # noqa: ANN001, ANN202
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        v, *given = (rows.filter(pc.equal(rows.column("what"), k)) for k in range(3))
        names = pc.unique(v.column("scope"))
        e = e.filter(pc.is_in(e.column("scope"), value_set=names))
        code, of = (np.asarray(pc.index_in(d.column("scope"), value_set=names).to_numpy(), "i8") for d in (v, e))
        order = np.lexsort((v.column("id").to_numpy(), code))
        code, ids = code[order], v.column("id").to_numpy()[order]
        n, m, src, dst, w = len(ids), len(names), *(e.column(c).to_numpy() for c in ("src", "dst", "w"))
        x = np.zeros(n)
        if n:
            # one number for scope and id, in the order of both
            known = np.unique(ids)
            here = code * len(known) + np.searchsorted(known, ids)
            src, dst = (np.searchsorted(here, of * len(known) + np.searchsorted(known, z)) for z in (src, dst))
            p = w / np.bincount(src, w, n)[src] if len(src) else w
            total = lambda z: np.bincount(code, z, m)

            def shares(g):  # noqa: ANN001, ANN202
                """1 in all in a scope, ids that aren't there counted."""
                g = g.filter(pc.is_in(g.column("scope"), value_set=names))
                of, at, value = np.asarray(pc.index_in(g.column("scope"), value_set=names).to_numpy(), "i8"), g.column("id").to_numpy(), g.column("value").to_numpy()
                place = np.minimum(np.searchsorted(known, at), len(known) - 1)
                key = of * len(known) + place
                to = np.minimum(np.searchsorted(here, key), n - 1)
                there = (known[place] == at) & (here[to] == key)
                out = np.zeros(n)
                out[to[there]] = (value / np.bincount(of, value, m)[of])[there]
                return out

            u, x = (1.0 / np.bincount(code, minlength=m)[code] if same else shares(d) for same, d in zip(even, given, strict=True))
            live = np.ones(m, bool)
            for _ in range(opts.fixed_iters or opts.max_iter):
                y = opts.damping * np.bincount(dst, x[src] * p, n)
                new = y + (total(x) - total(y))[code] * u
                change, x = total(np.abs(new - x)), new if live.all() else np.where(live[code], new, x)
                if not opts.fixed_iters:
                    live &= change >= opts.tol
                    if not live.any():
                        break
        return pa.table({"scope": names.take(pa.array(code)) if n else pa.array([], pa.string()), "id": pa.array(ids, pa.int64()), "score": pa.array(x, pa.float64())})

    w = F.lit(1.0) if weight is None else F.col(weight).cast("double")
    group = F.pmod(F.xxhash64("scope"), F.lit(SCOPE_GROUPS)).alias("group")
    e = edges.select(group, "scope", "src", "dst", w.alias("w"))
    rows = vertices.select(group, "scope", "id", F.lit(0).alias("what"), F.lit(None).cast("double").alias("value"))
    for what, given in ((1, teleport), (2, start)):
        if given is not None:
            rows = rows.union(given.select(group, "scope", "id", F.lit(what), F.coalesce(F.col("value").cast("double"), F.lit(0.0))))
    return rows.groupBy("group").cogroup(e.groupBy("group")).applyInArrow(solve, SCORES)


def tiers(vertices: DataFrame, edges: DataFrame, limit: int) -> DataFrame:
    """scope, large: whether its vertices and edges are too many for a task."""
    return vertices.select("scope").union(edges.select("scope")).groupBy("scope").agg((F.count("*") > limit).alias("large"))


def stationary(vertices: DataFrame, edges: DataFrame, opts: RankOptions = RankOptions(), weight: str | None = None, teleport: DataFrame | None = None, start: DataFrame | None = None) -> DataFrame:
    """scope, id, score: each scope by the way its size asks for."""
    # each of them has block_limit rows, so their names are few
    names = tiers(vertices, edges, opts.block_limit).filter("large").select("scope").collect()
    if not names:
        return solve_blocks(vertices, edges, opts, weight, teleport, start)
    large = vertices.sparkSession.createDataFrame(names, "scope string")
    given = [None if g is None else cut(g) for g in (teleport, start)]
    part = lambda frames, how: [None if df is None else df.join(large, "scope", how) for df in frames]
    small, big = (solve(*part((vertices, edges), how), opts, weight, *part(given, how)) for solve, how in ((solve_blocks, "left_anti"), (iterate, "left_semi")))
    return small.union(big)


def as_scope(vertices: DataFrame, links: DataFrame) -> tuple[DataFrame, DataFrame]:
    """A whole graph as one scope."""
    return vertices.select(F.lit("").alias("scope"), F.col("page_id").alias("id")), links.select(F.lit("").alias("scope"), "src", "dst")


def power_rank(vertices: DataFrame, links: DataFrame, opts: RankOptions = RankOptions(), teleport: DataFrame | None = None, start: DataFrame | None = None, distributed: bool | None = None, trace: list | None = None) -> DataFrame:
    """page_id, score of the complete graph: what distributed ranks are compared with. teleport, start: page_id, value.

    ``distributed`` asks for one way or the other; by default the graph's size decides.
    """
    v, e = as_scope(vertices, links)
    given = [None if g is None else g.select(F.lit("").alias("scope"), F.col("page_id").alias("id"), "value") for g in (teleport, start)]
    if trace is not None or distributed:
        out = iterate(v, e, opts, None, *given, trace=trace)
    elif distributed is None:
        out = stationary(v, e, opts, None, *given)
    else:
        out = solve_blocks(v, e, opts, None, *given)
    return out.select(F.col("id").alias("page_id"), "score")


def rank_one_step(vertices: DataFrame, edges: DataFrame, start: DataFrame, opts: RankOptions = RankOptions(), teleport: DataFrame | None = None) -> DataFrame:
    """scope, id, score after exactly one step from ``start`` (scope, id, value), for all scopes at once."""
    return stationary(vertices, edges, replace(opts, fixed_iters=1), None, teleport, start)


def recurrence_rank(vertices: DataFrame, links: DataFrame, iters: int = 30, damping: float = 0.85) -> DataFrame:
    """page_id, score of the textbook recurrence: all start with 1, each is 1 - d plus d times what links bring; nothing is given back."""
    p = cut(transitions(as_scope(vertices, links)[1]).select("src", "dst", "p"))
    x = vertices.select("page_id", F.lit(1.0).alias("score"))
    for k in range(1, iters + 1):
        got = x.join(p, F.col("page_id") == F.col("src")).groupBy(F.col("dst").alias("page_id")).agg(F.sum(F.col("score") * F.col("p")).alias("y"))
        x = vertices.select("page_id").join(got, "page_id", "left").select("page_id", (1 - damping + damping * F.coalesce("y", F.lit(0.0))).alias("score"))
        if k % 5 == 0 or k == iters:
            x = cut(x)
    return x
