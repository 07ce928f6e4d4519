"""One plan for each join tree: filters on each table, joins along the foreign keys."""

from __future__ import annotations

from functools import reduce
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.normalize import canonical, tokens
from ..sources.catalog import Published, Publication
from .graph import JoinTree

#: More ways than this to deal keywords to tables, and the conditions are joined by OR above the joins instead.
MOST_ASSIGNMENTS = 64

Places = dict[str, list[Published]]


class Word(str):
    """A keyword that other words may stand for: any of its forms counts."""

    forms: tuple[str, ...]

    def __new__(cls, word: str, forms=()) -> Word:
        out = super().__new__(cls, word)
        out.forms = tuple(dict.fromkeys((word, *forms)))
        return out


def forms(kw: str) -> tuple[str, ...]:
    return kw.forms if isinstance(kw, Word) else (kw,)


class Restrict:
    """How a table is narrowed down to the rows that hold a keyword."""

    def start(self, table: str) -> DataFrame:
        """The table, with whatever the restriction needs beside its columns."""
        raise NotImplementedError

    def __call__(self, df: DataFrame, table: str, kw: str, columns: list[Published]) -> DataFrame:
        raise NotImplementedError


def holds(pub: Publication, c: Published, kw: str, match: str = "token", prefix: str = "") -> Column:
    """Whether a cell holds the keyword or another of its forms. Values that are no strings are compared in the column's own
    type, so that the test reaches the scan."""
    col, some = F.col(f"`{prefix}{c.column}`"), forms(kw)
    either = lambda tests: reduce(lambda a, b: a | b, tests)
    if c.unit == "token" or match == "substring":
        text = F.lower(col.cast("string"))
        found = either([F.contains(text, F.lit(str(w))) for w in some])
        return found if match == "substring" else found & F.arrays_overlap(tokens(col), F.array(*[F.lit(str(w)) for w in some]))
    if c.kind == "string":
        return F.lower(F.trim(col)).isin([str(w) for w in some])
    if c.kind in ("double", "float"):
        return canonical(col, c.kind).isin([str(w) for w in some])
    if c.kind in INTEGERS:  # the text of a number is one spelling of it
        some = [w for w in some if spells_integer(w)] or [None]
    return either([col == F.lit(None if w is None else str(w)).try_cast(c.kind) for w in some])


INTEGERS = ("tinyint", "smallint", "int", "bigint")


def spells_integer(word: str) -> bool:
    return word.removeprefix("-").isascii() and word.removeprefix("-").isdecimal() and str(int(word)) == word


def holds_any(pub: Publication, columns: list[Published], kw: str, match: str = "token", prefix: str = "") -> Column:
    """Whether any of the cells holds the keyword; null instead of false where a cell is null, so filters reach the scan."""
    return reduce(lambda a, b: a | b, [holds(pub, c, kw, match, prefix) for c in columns])


def assignments(tree: JoinTree, places: Places) -> list[dict[str, str]]:
    """Ways to deal each keyword to the first table (by name) of the tree that holds it in a row; the ways are disjoint."""
    order = sorted(tree.nodes)
    tables = [[t for t in order if any(c.table == t for c in cs)] for cs in places.values()]
    return [dict(zip(places, way)) for way in product(*tables)]


def prefixed(df: DataFrame, table: str) -> DataFrame:
    return df.select(*[F.col(f"`{c}`").alias(f"{table}__{c}") for c in df.columns])


def joined(tree: JoinTree, frames: dict[str, DataFrame], first: str) -> DataFrame:
    """Inner joins along the tree, outwards from a table."""
    out, inside, edges = prefixed(frames[first], first), {first}, set(tree.edges)
    while edges:
        e = min((e for e in edges if (e.a in inside) != (e.b in inside)), key=lambda e: e.id)
        edges.discard(e)
        new = e.b if e.a in inside else e.a
        k = e.key
        out = out.join(prefixed(frames[new], new), F.col(f"{k.child}__{k.child_column}") == F.col(f"{k.parent}__{k.parent_column}"))
        inside.add(new)
    return out


def reduced(tree: JoinTree, frames: dict[str, DataFrame], root: str) -> dict[str, DataFrame]:
    """Semi-join reduction from the leaves to the root: join trees have no cycles, so this bounds what the joins make."""
    frames = dict(frames)

    def visit(node: str, via: int | None) -> None:
        for e in sorted(tree.edges, key=lambda e: e.id):
            if node in (e.a, e.b) and e.id != via:
                to = e.other(node)
                visit(to, e.id)
                k = e.key
                mine, theirs = (k.child_column, k.parent_column) if node == k.child else (k.parent_column, k.child_column)
                frames[node] = frames[node].join(frames[to].select(F.col(theirs).alias("_key")), F.col(mine) == F.col("_key"), "left_semi")

    visit(root, None)
    return frames


def tree_frame(pub: Publication, tree: JoinTree, places: Places, match: str = "token", restrict: Restrict | None = None, reduce_first: bool = False) -> DataFrame:
    """Rows of the tree's join that hold all keywords; columns are table__column.

    A keyword with places in several tables makes one plan for each table, in which the tables before it don't hold it:
    each condition then stays on one table and is filtered before the joins."""
    order = sorted(tree.nodes)
    here = {kw: [c for c in cs if c.table in tree.nodes] for kw, cs in places.items()}
    ways = assignments(tree, here)
    on = lambda kw, t: [c for c in here[kw] if c.table == t]
    if len(ways) > MOST_ASSIGNMENTS:
        rows = joined(tree, {t: pub.frame(t) for t in order}, order[0])
        for kw in here:
            rows = rows.where(reduce(lambda a, b: a | b, [holds_any(pub, on(kw, t), kw, match, f"{t}__") for t in order if on(kw, t)]))
        return rows
    out = None
    for way in ways:
        frames = {}
        for t in order:
            own = [kw for kw, to in way.items() if to == t]
            df = restrict.start(t) if restrict and own else pub.frame(t)
            names = pub.frame(t).columns
            for kw, to in way.items():
                if to == t:
                    df = restrict(df, t, kw, on(kw, t)) if restrict else df.where(holds_any(pub, on(kw, t), kw, match))
                elif t < to and on(kw, t):
                    df = df.where(~F.coalesce(holds_any(pub, on(kw, t), kw, match), F.lit(False)))
            frames[t] = df.select(*[f"`{c}`" for c in names])
        first = min(set(way.values()), default=order[0])
        rows = joined(tree, reduced(tree, frames, first) if reduce_first else frames, first)
        rows = rows.select(*sorted(rows.columns))
        out = rows if out is None else out.unionByName(rows)
    return out


def tree_sql(pub: Publication, tree: JoinTree, places: Places) -> tuple[str, dict[str, str]]:
    """The same as a SQL statement over views named as the tables, and its named parameters."""
    order = sorted(tree.nodes)
    here = {kw: [c for c in cs if c.table in tree.nodes] for kw, cs in places.items()}
    args = {f"k{i}": kw for i, kw in enumerate(here)}

    def test(c: Published, k: str) -> str:
        if c.unit == "token":
            return f"array_contains(split(lower({c.table}.{c.column}), '[^\\\\p{{L}}\\\\p{{N}}]+'), :{k})"
        if c.kind == "string":
            return f"lower(trim({c.table}.{c.column})) = :{k}"
        if c.kind in ("double", "float"):
            return f"cast(cast({c.table}.{c.column} as decimal(18,2)) as string) = :{k}"
        return f"{c.table}.{c.column} = try_cast(:{k} as {c.kind})"

    tests = ["(" + " or ".join(f"coalesce({test(c, k)}, false)" for c in here[kw]) + ")" for k, kw in args.items()]
    links = [f"{e.key.child}.{e.key.child_column} = {e.key.parent}.{e.key.parent_column}" for e in sorted(tree.edges, key=lambda e: e.id)]
    columns = ", ".join(f"{t}.{f.name} as {t}__{f.name}" for t in order for f in pub.frame(t).schema)
    return f"select {columns} from {', '.join(order)} where {' and '.join([*links, *tests])}", args
