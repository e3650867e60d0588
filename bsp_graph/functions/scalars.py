"""Column functions for ids, hosts, time, events' properties and bounded lists."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def host_of(url: Column) -> Column:
    return F.regexp_extract(url, r"^\w+://([^/?#]+)", 1)


def path_of(url: Column) -> Column:
    """What follows the host, up to a query; the text itself where there is no host."""
    return F.regexp_extract(url, r"^(?:\w+://[^/?#]+)?([^?#]*)", 1)


def make_id(*parts: Column) -> Column:
    return F.concat_ws(":", *[p.cast("string") for p in parts])


def time_bucket(ts: Column, seconds: int) -> Column:
    """Number of the bucket of so many seconds since the epoch."""
    return F.floor(F.unix_micros(ts.cast("timestamp")) / F.lit(seconds * 1_000_000)).cast("long")


def edge_prop(props: Column, name: str = "k") -> Column:
    """A whole number out of JSON text; null where there is none."""
    return F.get_json_object(props, f"$.{name}").cast("long")


def random_unit(seed: int, number: int, key: Column) -> Column:
    """Chance of a vertex in a round: a function of seed, round and id alone, so a repeated round draws the same."""
    text = F.concat(F.lit(f"{seed}:{number}:"), key.cast("string"))
    return (F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("double") + 0.5) / float(1 << 32)


def add_member(members: Column, one: Column) -> Column:
    return F.array_sort(F.array_union(members, F.array(one)))


def best_of(lists: Column, k: int) -> Column:
    """The k largest different entries of several lists, largest first."""
    return F.slice(F.reverse(F.array_sort(F.array_distinct(F.flatten(lists)))), 1, k)
