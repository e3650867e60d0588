"""Declarative vertex programs: functions from a round's context to Columns."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import Column
from pyspark.sql import functions as F

COMBINERS: dict[str, Callable[[Column], Column]] = {
    "sum": F.sum, "min": F.min, "max": F.max, "count": F.count, "and": F.bool_and, "or": F.bool_or,
}
#: How results of a combiner at the senders combine at the receiver, where it is not by the same combiner.
MERGES = {"count": F.sum}


@dataclass
class Ctx:
    """What every vertex may know of a round: its number, the graph's size, last round's aggregates, the phase of the program."""

    round: int
    num_vertices: int
    num_edges: int
    agg: dict = field(default_factory=dict)
    phase: int = 0


@dataclass
class Agg:
    """An aggregate over a value of the vertices that ran in a round, kept so by the engine.

    kind: "sum", "min", "max", "count", "mean", "and", "or", "distinct" (approximate), "histogram" (of `bounds`: the number
    of values below the first, from each up to the next, and from the last on), or a function from a Column, null for
    vertices that did not run, to an aggregate.
    """

    kind: str | Callable[[Column], Column]
    value: Column | str
    bounds: tuple = ()

    def over(self, ran: Column) -> Column:
        value = F.when(ran, F.col(self.value) if isinstance(self.value, str) else self.value)
        if callable(self.kind):
            return self.kind(value)
        if self.kind == "histogram":
            edges = [None, *self.bounds, None]
            inside = lambda a, b: (value >= a if a is not None else value.isNotNull()) & (value < b if b is not None else F.lit(True))
            return F.array(*[F.count_if(inside(a, b)) for a, b in zip(edges, edges[1:])])
        return {"mean": F.avg, "distinct": F.approx_count_distinct, **COMBINERS}[self.kind](value)


@dataclass
class TopK:
    """A combiner that keeps the first `k` messages of a receiver, as a sorted array; of each sender's partition no more than `k` travel."""

    k: int
    largest: bool = False


@dataclass
class VertexProgram:
    """A vertex's part in a round.

    initial   state columns of every vertex, over the vertex table
    compute   ctx -> new state columns, over the old ones, `msg` (combined; null without messages) and `got`;
              the keys `send` and `halt` say whether it sends messages and whether it goes to sleep
    message   ctx -> the message along an edge, over the sender's state and the edge's columns
    send_to   ctx -> array of (dst, m) over the sender's state: messages to any ids, beside those along edges
    along     whether senders relay along their edges at all
    combine   a name of COMBINERS, a TopK, or a function to an aggregate that may be applied again to its results;
              the default gathers an array
    aggregate name -> Agg, or a function of the Column `ran` to an aggregate; seen by all in the next round
    sticky    names of aggregates that also hold what was aggregated before, and how: a name or a function of two values
    edges     ctx -> new edge columns over the state and the edge, for the out-edges of vertices that ran; `keep` false
              drops the edge; None in rounds that leave the edges alone
    mutate    ctx -> requests over the state of vertices that ran: arrays under the keys remove_edges (src, dst),
              remove_vertices (ids), add_vertices (id and state columns), add_edges (src and the edge's columns);
              None in rounds without
    master    called with the context before each round; may change its phase
    deterministic  whether a vertex does the same when a round is done again
    """

    initial: Callable[[Ctx], dict[str, Column]]
    compute: Callable[[Ctx], dict[str, Column]]
    message: Callable[[Ctx], Column]
    combine: str | TopK | Callable[[Column], Column] | None = None
    aggregate: dict[str, Agg | Callable[[Column], Column]] = field(default_factory=dict)
    sticky: dict[str, str | Callable] = field(default_factory=dict)
    edge_filter: Callable[[Ctx], Column] | None = None
    stop: Callable[[Ctx], bool] | None = None
    default: Callable[[Ctx], dict[str, Column]] | None = None
    send_to: Callable[[Ctx], Column | None] | None = None
    along: bool = True
    edges: Callable[[Ctx], dict[str, Column] | None] | None = None
    mutate: Callable[[Ctx], dict[str, Column] | None] | None = None
    master: Callable[[Ctx], None] | None = None
    deterministic: bool = True


def phased(steps: list[VertexProgram], done: str, **options) -> VertexProgram:
    """One program of several, over the first one's state: the next one begins when the `and` aggregate `done` holds for all vertices that ran.

    The last step goes on by itself to its end.
    """
    first = steps[0]

    def master(ctx: Ctx) -> None:
        if ctx.agg.get(done) and ctx.phase + 1 < len(steps):
            ctx.phase += 1

    def at(name: str):
        return lambda ctx: getattr(steps[ctx.phase], name)(ctx)

    return replace(first, compute=at("compute"), message=at("message"), master=master, **options)


def gather(combine) -> Callable[[Column], Column]:
    if combine is None:
        return F.collect_list
    return COMBINERS[combine] if isinstance(combine, str) else combine


def merge(combine) -> Callable[[Column], Column]:
    """How combined messages of several senders combine."""
    return MERGES.get(combine, gather(combine)) if isinstance(combine, str) else gather(combine)
