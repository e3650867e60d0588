"""The round loop.

A round is one plan with one shuffle, that of the messages: the state of the last round joins its co-located edges, the
messages are combined before and after the exchange, and the new state is the old one left-joined with its inbox. The
state is written to the shared folder each round, placed by id: plans stay as small as the first one, and a lost
executor costs no more than the round under way. Totals of a round (awake, sending, messages, aggregates) are observed
in the same job.

While few vertices run, only rows that changed since the last whole state are written, beside that state; when they are
more than a share of all, the whole state is written again. Files that no later round reads are deleted as rounds go on.

With a placement, vertices and edges lie in the partition that it names. Messages are then combined within the sender's
partition, counted there, exchanged by the receiver's part, and combined again.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce
from time import perf_counter

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..model import PropertyGraph
from ..session import forget, reliable, round_settings
from .mutations import Handlers, Mutations, apply_mutations
from .placement import Placement
from .program import Agg, Ctx, TopK, VertexProgram, gather, merge

#: Columns that are the engine's own.
_RESERVED = {"id", "part", "to_part", "out_degree", "halted", "send", "sent", "received", "ran", "late", "msg", "got", "n", "now"}
#: Share of the vertices up to which changed rows are kept apart from the whole state, and the vertices from which that is
#: worth a further join a round.
DELTA_SHARE, DELTA_FROM = 0.25, 1_000_000


@dataclass
class RunResult:
    vertices: DataFrame
    rounds: int
    stats: list[dict]
    aggregates: list[dict] = field(default_factory=list)
    seconds: float = 0.0
    edges: DataFrame | None = None

    def stats_table(self) -> DataFrame:
        names = list(dict.fromkeys(k for s in self.stats for k in s))
        rows = [tuple(float(s.get(k, 0)) if k == "seconds" else int(s.get(k, 0)) for k in names) for s in self.stats]
        return self.vertices.sparkSession.createDataFrame(rows, ", ".join(f"{k} {'double' if k == 'seconds' else 'long'}" for k in names))


@dataclass
class Placed:
    """Edges in place, and how rows are dealt: by the id's hash, or by the parts of a placement."""

    edges: DataFrame
    num_parts: int
    placement: Placement | None = None

    @property
    def keys(self) -> list[str]:
        return ["part", "id"] if self.placement else ["id"]

    @property
    def by(self) -> str:
        return "part" if self.placement else "id"

    def rows(self, df: DataFrame) -> DataFrame:
        """Rows with an id, where their vertex is."""
        if self.placement:
            df = self.placement.placed(df.drop("part"), "id", "part")
        return df.repartition(self.num_parts, self.by)

    def in_place(self, edges: DataFrame, storage: StorageLevel) -> "Placed":
        """These edges (id, dst, ...) beside their sources, sorted and kept."""
        if self.placement:
            edges = self.placement.placed(edges.drop("to_part"), "dst", "to_part")
        kept = self.rows(edges).sortWithinPartitions(*self.keys).persist(storage)
        return Placed(kept, self.num_parts, self.placement)

    def degrees(self) -> DataFrame:
        return self.edges.groupBy(*self.keys).agg(F.count(F.lit(1)).alias("out_degree"))


def place(g: PropertyGraph, placement: Placement | None = None, storage: StorageLevel = StorageLevel.MEMORY_AND_DISK) -> tuple[DataFrame, Placed]:
    """Vertices with out-degrees, and edges, both dealt alike; edges are cached in order."""
    home = Placed(None, placement.parts if placement else g.num_parts, placement).in_place(g.edges.withColumnRenamed("src", "id"), storage)
    vertices = home.rows(g.vertices).join(home.degrees(), home.keys, "left").withColumn("out_degree", F.coalesce("out_degree", F.lit(0).cast("long")))
    return vertices, home


def messages(state: DataFrame, home: Placed, program: VertexProgram, ctx: Ctx) -> DataFrame:
    """(src, dst, m) of a round, with the parts of both under a placement."""
    own = ["part"] if home.placement else []
    senders = state.where("send")
    out = None
    if program.along:
        sent = senders.join(home.edges, home.keys)
        if program.edge_filter is not None:
            sent = sent.where(program.edge_filter(ctx))
        out = sent.select(F.col("id").alias("src"), "dst", *own, *(["to_part"] if own else []), program.message(ctx).alias("m"))
    direct = program.send_to(ctx) if program.send_to is not None else None
    if direct is not None:
        one = senders.select(F.col("id").alias("src"), *own, F.explode(direct).alias("d")).select("src", F.col("d.dst").alias("dst"), *own, F.col("d.m").alias("m"))
        if own:
            one = home.placement.placed(one, "dst", "to_part")
        one = one.select("src", "dst", *own, *(["to_part"] if own else []), "m")
        out = one if out is None else out.unionByName(one)
        if own:  # a union forgets where its rows lie
            out = out.repartition(home.num_parts, "part")
    if out is None:
        raise ValueError("a program that does not send along edges must say where to send")
    return out


def _top(rows: DataFrame, keys: list[str], kind: TopK) -> DataFrame:
    """At most k messages a key; Spark's group limit cuts each partition before an exchange, too."""
    order = F.col("m").desc() if kind.largest else F.col("m")
    return rows.withColumn("rank", F.row_number().over(Window.partitionBy(*keys).orderBy(order))).where(F.col("rank") <= kind.k)


def combined(sent: DataFrame, program: VertexProgram, home: Placed | int, at_sender: bool = True, seen: Observation | None = None) -> DataFrame:
    """One row a receiver (id, msg, n); without combining at the sender, the rows themselves are shuffled."""
    home = home if isinstance(home, Placed) else Placed(None, home)
    n, kind = home.num_parts, program.combine
    early = at_sender and kind is not None
    to = ["to_part", "dst"] if home.placement else ["dst"]
    names = [F.col("dst").alias("id"), *([F.col("to_part").alias("part")] if home.placement else [])]
    if isinstance(kind, TopK):
        count = sent.groupBy(*to).agg(F.count(F.lit(1)).alias("n"))
        best = _top(sent if early and not home.placement else sent.repartition(n, to[0]), to, kind).groupBy(*to).agg(F.collect_list("m").alias("m"))
        return best.join(count, to).select(*names, F.sort_array("m", asc=not kind.largest).alias("msg"), "n")
    one = F.lit(1).cast("long")
    if not home.placement:
        rows = sent if early else sent.repartition(n, "dst")
        return rows.groupBy(*names).agg(gather(kind)(F.col("m")).alias("msg"), F.count(F.lit(1)).alias("n"))
    if early:
        # Rows lie with their sender, so this grouping needs no exchange: it is the combiner at the sender.
        rows = sent.groupBy("part", *to).agg(gather(kind)(F.col("m")).alias("m"), F.count(F.lit(1)).alias("n"))
    else:
        rows = sent.select("part", *to, "m", one.alias("n"))
    if seen is not None:
        away = F.col("part") != F.col("to_part")
        rows = rows.observe(seen, F.count(F.lit(1)).alias("shipped"), F.coalesce(F.sum("n"), F.lit(0)).alias("posted"), F.count_if(away).alias("remote"), F.coalesce(F.sum(F.when(~away, F.col("n"))), F.lit(0)).alias("local"))
    fold = merge(kind) if early else gather(kind)
    return rows.repartition(n, "to_part").groupBy(*names).agg(fold(F.col("m")).alias("msg"), F.sum("n").alias("n"))


def advance(base: DataFrame, inbox: DataFrame, program: VertexProgram, ctx: Ctx, names: list[str], keys: list[str] | None = None, more: list[str] | None = None) -> DataFrame:
    """The state after a round: vertices with messages or awake compute, the others stay as they are."""
    keys = keys or ["id"]
    joined = base.join(inbox, keys, "left").withColumn("got", F.col("n").isNotNull())
    ran = F.col("got") | ~F.col("halted")
    new = program.compute(ctx)
    return joined.select(
        *keys, "out_degree",
        *[(F.when(ran, new[k]).otherwise(F.col(k)) if k in new else F.col(k)).alias(k) for k in names],
        F.when(ran, F.coalesce(new.get("halt", F.lit(True)), F.lit(False))).otherwise(F.col("halted")).alias("halted"),
        (ran & F.coalesce(new.get("send", F.lit(False)), F.lit(False))).alias("send"),
        F.coalesce("n", F.lit(0).cast("long")).alias("received"), ran.alias("ran"), *(more or []), *([F.col("send").alias("sent")] if more else []),
    )


def _same_types(before: list, after: list, names: list[str]) -> None:
    """A program must keep the types of its state."""
    old, new = dict(before), dict(after)
    wrong = {k: (old[k], new[k]) for k in names if old[k] not in ("void", new[k])}
    if wrong:
        raise TypeError(f"the state changes its types: {wrong}")


class _State:
    """The whole state of a round, and the rows that changed since."""

    def __init__(self, base: DataFrame, keys: list[str], names: list[str]):
        self.base, self.changed, self.keys, self.names = base, None, keys, names

    def all(self, mark: bool = False) -> DataFrame:
        """One row a vertex; with `mark`, the column `late` tells rows that changed since."""
        if self.changed is None:
            return self.base.withColumn("late", F.lit(False)) if mark else self.base
        # rows of the base that have no later version did not run since; those that sent when it was written have one
        other = [c for c in self.base.columns if c not in self.keys]
        late = self.changed.select(*self.keys, *[F.col(c).alias(f"late_{c}") for c in other], F.lit(True).alias("late"))
        joined = self.base.join(late, self.keys, "left").withColumn("late", F.coalesce("late", F.lit(False)))
        rows = joined.select(*self.keys, *[F.when(F.col("late"), F.col(f"late_{c}")).otherwise(F.col(c)).alias(c) for c in other], "late")
        return rows if mark else rows.drop("late")

    def senders(self) -> DataFrame:
        return self.base if self.changed is None else self.changed

    def free(self, but: "_State | None" = None) -> None:
        for df in (self.base, self.changed):
            if df is not None and (but is None or (df is not but.base and df is not but.changed)):
                forget(df)


def run(
    g: PropertyGraph, program: VertexProgram, *, max_rounds: int = 100_000, at_sender: bool = True, on_missing: str | Callable = "drop", store=None, resume: bool = False,
    stop_after: int | None = None, log=None, placement: Placement | None = None, handlers: Handlers | None = None, delta_share: float = DELTA_SHARE, delta_from: int = DELTA_FROM,
    storage: StorageLevel = StorageLevel.MEMORY_AND_DISK, status=None,
) -> RunResult:
    """Runs to quiescence (all asleep, nothing in flight), to `max_rounds`, or to the program's own stop.

    on_missing: what becomes of messages to ids without a vertex: "drop", "create", "prune_edge", "fail", or a function
    from (rows (id, msg, n), context) to vertices to make (id and state columns).
    store: a CheckpointStore; with `resume` the run goes on from its last complete round. `stop_after` ends it early.
    log: a MessageLog that keeps all messages, for confined recovery. placement: where vertices lie, the hash of the id
    by default. handlers: how requests to change the graph meet. storage: where edges are kept. status: a StatusBoard.
    delta_share, delta_from: when changed rows alone are written.
    """
    spark = g.vertices.sparkSession
    began = perf_counter()
    with round_settings(spark, placement.parts if placement else g.num_parts):
        placed, home = place(g, placement, storage)
        keys = home.keys
        stats: list[dict] = []
        aggregates: list[dict] = []
        sticky: dict = {}
        changed_edges = False

        # the same in every round, so built once
        totals_of = [
            F.count(F.lit(1)).alias("vertices"), F.count_if("ran").alias("ran"), F.count_if(~F.col("halted")).alias("awake"),
            F.count_if("send").alias("senders"), F.coalesce(F.sum(F.when(F.col("send"), F.col("out_degree"))), F.lit(0)).alias("sent"),
            F.coalesce(F.sum("received"), F.lit(0)).alias("delivered"),
            *[(a.over(F.col("ran")) if isinstance(a, Agg) else a(F.col("ran"))).alias(f"agg_{k}") for k, a in program.aggregate.items()],
        ]

        def observed(rows: DataFrame) -> tuple[DataFrame, Observation]:
            seen = Observation()
            return rows.observe(seen, *totals_of), seen

        if resume and store is not None and (saved := store.latest()) is not None:
            ctx = Ctx(saved["round"], saved["vertices"], saved["edges"], saved["agg"], saved["phase"])
            if (kept := store.load_edges(spark, saved)) is not None:
                home.edges.unpersist()
                home, changed_edges = home.in_place(kept, storage), True
            names = list(program.initial(ctx))
            stats, aggregates, sticky = saved["stats"], saved["aggregates"], saved["sticky"]
            state = _State(reliable(home.rows(store.load(spark, saved)).sortWithinPartitions(*keys)), keys, names)
            row = stats[-1]
        else:
            placed = placed.persist(storage)
            size = placed.agg(F.count(F.lit(1)), F.sum("out_degree")).first()
            ctx = Ctx(0, size[0], size[1] or 0)
            # Round 0: everyone is awake and has no messages.
            first = program.initial(ctx)
            names = list(first)
            if taken := sorted(_RESERVED & set(names)):
                raise ValueError(f"names that the engine needs: {taken}")
            start = placed.select(*keys, "out_degree", *[c.alias(k) for k, c in first.items()]).withColumns({"msg": F.lit(None), "got": F.lit(False)})
            new = program.compute(ctx)
            rows = start.select(
                *keys, "out_degree", *[(new[k] if k in new else F.col(k)).alias(k) for k in names],
                F.coalesce(new.get("halt", F.lit(True)), F.lit(False)).alias("halted"), F.coalesce(new.get("send", F.lit(False)), F.lit(False)).alias("send"),
                F.lit(0).cast("long").alias("received"), F.lit(True).alias("ran"),
            )
            _same_types(start.dtypes, rows.dtypes, names)
            t = perf_counter()
            rows, seen = observed(rows)
            state = _State(reliable(rows), keys, names)
            row = _note(stats, aggregates, sticky, program, ctx, dict(seen.get), perf_counter() - t)
            home, state, asked = _reshape(g, program, ctx, home, state, handlers, storage)
            changed_edges |= asked
            placed.unpersist()
        while (row["awake"] or row["senders"]) and ctx.round < max_rounds and not (program.stop and program.stop(ctx)) and (stop_after is None or ctx.round < stop_after):
            ctx.round += 1
            if program.master is not None:
                program.master(ctx)
            t = perf_counter()
            sent = messages(state.senders(), home, program, ctx)
            if log is not None:
                sent = log.keep(sent, ctx.round, home)
            posted = Observation() if home.placement and not isinstance(program.combine, TopK) else None
            counted = None
            if posted is None and not isinstance(program.combine, TopK) and (program.edge_filter is not None or program.send_to is not None):
                counted = Observation()
                sent = sent.observe(counted, F.count(F.lit(1)).alias("posted"))
            inbox = combined(sent, program, home, at_sender, posted)
            if on_missing != "drop":
                inbox = reliable(inbox)  # read twice
            # Few rows can have run if few messages are under way: then only those are written.
            some = delta_share > 0 and ctx.num_vertices >= delta_from and on_missing in ("drop", "fail") and row["sent"] + row["awake"] + row["senders"] + row.get("late", 0) < delta_share * ctx.num_vertices
            base = state.all(mark=some)
            if on_missing != "drop":
                base, home, gone = _missing(base, home, inbox, program, ctx, on_missing, names, storage)
                changed_edges |= gone
            after = advance(base, inbox, program, ctx, names, keys, ["late"] if some else None)
            if ctx.round <= 2:
                _same_types(base.dtypes, after.dtypes, names)
            after, seen = observed(after)
            old = state
            if some:
                kept = after.where("ran OR late OR sent").drop("late", "sent")
                state = _State(old.base, keys, names)
                state.changed = reliable(kept)
            else:
                state = _State(reliable(after), keys, names)
            totals = dict(seen.get)
            for o in (posted, counted):
                if o is not None:
                    stats[-1]["sent"] = o.get["posted"]
            if posted is not None:
                totals |= {k: posted.get[k] for k in ("posted", "shipped", "remote", "local")}
            row = _note(stats, aggregates, sticky, program, ctx, totals, perf_counter() - t)
            row["late"] = totals["ran"] + row.get("late", 0) if some else 0
            old.free(but=state)
            home, state, asked = _reshape(g, program, ctx, home, state, handlers, storage)
            changed_edges |= asked
            if store is not None:
                store.offer(state.all, ctx, stats, aggregates, sticky, home.edges if changed_edges else None)
            if status is not None:
                status.note(ctx, stats[-1])
        home.edges.unpersist()
        result = state.all().select("id", "out_degree", *names)
        left = None
        if changed_edges:
            left = home.edges.drop("part", "to_part").withColumnRenamed("id", "src")
    return RunResult(result, ctx.round, stats, aggregates, perf_counter() - began, left if left is not None else g.edges)


def run_recovering(g: PropertyGraph, program: VertexProgram, store, attempts: int = 3, **options) -> RunResult:
    """As `run`; a run that fails goes on from its last checkpoint, at most `attempts` times in all."""
    for k in range(attempts):
        try:
            return run(g, program, store=store, resume=k > 0, **options)
        except (TypeError, KeyError, ValueError):
            raise  # the program's own faults come again
        except Exception:
            if k + 1 == attempts:
                raise
    raise AssertionError


_FOLDS = {"sum": lambda a, b: a + b, "min": min, "max": max, "and": lambda a, b: a and b, "or": lambda a, b: a or b, "histogram": lambda a, b: [x + y for x, y in zip(a, b)]}


def _note(stats, aggregates, sticky, program, ctx, row, seconds):
    """Keeps the totals, and sets what the next round sees: aggregates and the number of vertices."""
    agg = {k: row.pop(f"agg_{k}") for k in program.aggregate}
    for k, how in program.sticky.items():
        old = sticky.get(k)
        new = agg[k]
        fold = how if callable(how) else _FOLDS[how]
        sticky[k] = new if old is None else old if new is None else fold(old, new)
        agg[k] = sticky[k]
    ctx.agg = agg
    ctx.num_vertices = int(row["vertices"])
    aggregates.append({"round": ctx.round, **agg})
    stats.append({"round": ctx.round, **{k: int(v) for k, v in row.items()}, "seconds": round(seconds, 4)})
    return dict(stats[-1])


def _requests(state: DataFrame, columns: dict[str, Column]) -> Mutations | None:
    """What the vertices that ran ask for; None if nothing."""
    ran = state.where("ran")
    out = {}
    for name, c in columns.items():
        rows = ran.select(F.explode(c).alias("r"))
        kind = rows.schema["r"].dataType
        rows = rows.select("r.*") if kind.typeName() == "struct" else rows.select(F.col("r").alias("id"))
        rows = reliable(rows)
        if rows.limit(1).count():
            out[name] = rows
    return Mutations(**out) if out else None


def _reshape(g, program, ctx, home, state, handlers, storage):
    """The graph after a round's own edge updates, and then its requests; and whether any came."""
    updates = program.edges(ctx) if program.edges is not None else None
    columns = program.mutate(ctx) if program.mutate is not None else None
    if updates is None and columns is None:
        return home, state, False
    keys, rows = home.keys, state.all()
    edges, any_ = home.edges, False
    if updates is not None:
        kept = [c for c in edges.columns if c not in updates]
        ran = rows.where("ran").drop("received", "halted", "send")
        new = edges.join(ran.withColumn("now", F.lit(True)), keys, "left")
        values = [F.when(F.col("now"), v).otherwise(edges[k]).alias(k) for k, v in updates.items() if k != "keep"]
        if "keep" in updates:
            new = new.where(F.col("now").isNull() | updates["keep"])
        edges, any_ = reliable(new.select(*[edges[c] for c in kept], *values)), True
    asked = _requests(rows, columns) if columns is not None else None
    if asked is None and not any_:
        return home, state, False
    vertices = rows
    if asked is not None:
        first = (program.default or program.initial)(ctx)
        if asked.add_vertices is not None:
            given = asked.add_vertices
            asked.add_vertices = given.select(
                "id", F.lit(0).cast("long").alias("out_degree"), *[(F.col(k) if k in given.columns else first[k]).alias(k) for k in state.names],
                F.lit(False).alias("halted"), F.lit(False).alias("send"), F.lit(0).cast("long").alias("received"), F.lit(False).alias("ran"))
        plain = PropertyGraph(vertices.drop("part"), edges.drop("part", "to_part").withColumnRenamed("id", "src"), g.num_parts)
        out = apply_mutations(plain, asked, handlers)
        # sources made for new edges have no state yet
        made = F.col("ran").isNull()
        filled = {"halted": F.lit(False), "send": F.lit(False), "received": F.lit(0).cast("long"), "ran": F.lit(False)}
        vertices = out.vertices.select("id", "out_degree", *[F.when(made, first[k]).otherwise(F.col(k)).alias(k) for k in state.names], *[F.coalesce(k, v).alias(k) for k, v in filled.items()])
        edges = out.edges.withColumnRenamed("src", "id")
    fresh = home.in_place(reliable(edges), storage)
    degrees = fresh.degrees()
    vertices = fresh.rows(vertices.drop("out_degree")).join(degrees, keys, "left").withColumn("out_degree", F.coalesce("out_degree", F.lit(0).cast("long")))
    whole = reliable(vertices.select(*state.base.columns).sortWithinPartitions(*keys))
    size = whole.agg(F.count(F.lit(1)), F.sum("out_degree")).first()
    ctx.num_vertices, ctx.num_edges = size[0], size[1] or 0
    home.edges.unpersist()
    state.free()
    return fresh, _State(whole, keys, state.names), True


def _missing(state, home, inbox, program, ctx, how, names, storage):
    """State and edges after messages to ids without a vertex were dealt with, and whether edges went."""
    keys = home.keys
    gone = inbox.join(state.select(*keys), keys, "left_anti")
    if how == "fail":
        if (first := gone.select("id").first()) is not None:
            raise KeyError(f"a message was sent to {first[0]!r}, which is no vertex")
        return state, home, False
    if how == "prune_edge":
        lost = reliable(gone.select(F.col("id").alias("dst")))
        if not lost.limit(1).count():
            return state, home, False
        left = reliable(home.edges.join(lost, "dst", "left_anti").select(*home.edges.columns))
        home.edges.unpersist()
        home = home.in_place(left, storage)
        ctx.num_edges = left.count()
        return state, home, True
    if how == "create" or callable(how):
        if callable(how):
            made = how(gone, ctx)
            made = home.placement.placed(made.drop("part"), "id", "part") if home.placement else made
            values = [F.col(k) for k in names]
        else:
            first = (program.default or program.initial)(ctx)
            made, values = gone, [first[k].alias(k) for k in names]
        made = made.select(*keys, F.lit(0).cast("long").alias("out_degree"), *values, F.lit(False).alias("halted"), F.lit(False).alias("send"), F.lit(0).cast("long").alias("received"), F.lit(True).alias("ran"))
        both = state.unionByName(made)
        return both, home, False
    raise ValueError(how)


def total(stats: list[dict], key: str) -> int:
    return reduce(lambda a, s: a + s[key], stats, 0)
