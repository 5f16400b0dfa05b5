"""Column expressions on paths, which are arrays of vertex ids, and on floors, which are maps."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def hops(p: Column) -> Column:
    return F.size(p) - 1


def path_text(p: Column) -> Column:
    return F.array_join(p.cast("array<string>"), ">")


def parse_path(text: Column) -> Column:
    return F.split(text, ">").cast("array<bigint>")


def path_json(query_id: Column, p: Column) -> Column:
    return F.to_json(F.struct(query_id.alias("query_id"), p.alias("path")))


def path_is_simple(p: Column) -> Column:
    return F.size(p) == F.size(F.array_distinct(p))


def path_edges(p: Column) -> Column:
    """Array of (src, dst)."""
    return F.zip_with(F.slice(p, F.lit(1), F.size(p) - 1), F.slice(p, F.lit(2), F.size(p) - 1), lambda a, b: F.struct(a.alias("src"), b.alias("dst")))


def path_midpoint(p: Column, rule: str = "balanced") -> Column:
    """The vertex ceil(hops/2) hops from the start; rule="printed": the vertex number ceil(vertices/2)."""
    place = F.ceil(F.size(p) / 2) if rule == "printed" else F.ceil((F.size(p) - 1) / 2) + 1
    return F.element_at(p, place.cast("int"))


def on_trail(p: Column, v: Column) -> Column:
    return F.array_contains(p, v)


def append_vertex(p: Column, v: Column) -> Column:
    return F.array_append(p, v)


def join_halves(left: Column, right: Column) -> Column:
    """right starts where left ends."""
    return F.concat(left, F.slice(right, F.lit(2), F.size(right)))


def halves_disjoint(left: Column, right: Column) -> Column:
    return ~F.arrays_overlap(F.slice(left, F.lit(1), F.size(left) - 1), right)


def rest(neighbours: Column, cursor: Column) -> Column:
    """What of a neighbour list is still to be read."""
    return F.slice(neighbours, cursor + 1, F.greatest(F.size(neighbours) - cursor, F.lit(0)))


def floor_of(floors: Column, v: Column) -> Column:
    return F.coalesce(F.try_element_at(floors, v), F.lit(0))


def lower_floors(floors: Column, found: Column) -> Column:
    """Keys of floors take the lower of both values; keys of found only are not added."""
    return F.map_from_entries(F.transform(F.map_entries(floors), lambda e: F.struct(e["key"].alias("key"), F.least(e["value"], F.coalesce(F.try_element_at(found, e["key"]), e["value"])).alias("value"))))


def merge_floors(a: Column, b: Column) -> Column:
    """Key-wise maximum; a missing floor is no bound."""
    return F.map_zip_with(a, b, lambda _, x, y: F.greatest(F.coalesce(x, y), F.coalesce(y, x)))


def nearest_floor(lineage_floors: Column, v: Column) -> Column:
    """The floor at the deepest node of a lineage (array of maps, root first) that knows v, else 0."""
    return F.aggregate(lineage_floors, F.lit(0), lambda found, floors: F.coalesce(F.try_element_at(floors, v), found))


def admissible(level: Column, floor: Column, k: Column) -> Column:
    return level + 1 + floor <= k


def hits_target(v: Column, targets: Column) -> Column:
    return F.array_contains(targets, v)


def md5_mod(text: Column, n: int | Column) -> Column:
    """A hash that other SQL engines reproduce: 48 bits of MD5, modulo n."""
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 12), 16, 10).cast("bigint") % n


def cosine(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, p: s + p)
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


def page_hrefs(html: Column) -> Column:
    return F.regexp_extract_all(html, F.lit('href="([^"]*)"'), F.lit(1))


def props_k(props: Column) -> Column:
    return F.get_json_object(props, "$.k")


def edge_day(ts: Column) -> Column:
    return F.date_trunc("day", ts)


def epoch(ts: Column) -> Column:
    return F.unix_micros(ts)


def width_bound(memory: Column, graph: Column, alpha: float, beta: float, gamma: float, k: Column) -> Column:
    """New nodes a round may make so that k levels of them fit the memory that the graph leaves."""
    return F.greatest(F.floor((memory - graph * beta - gamma) / (k * alpha)).cast("bigint"), F.lit(1).cast("bigint"))
