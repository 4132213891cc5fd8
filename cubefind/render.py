"""Findings as sentences, and the series behind them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubefind.operators.peers import members
from cubefind.plans.chains import Chain
from cubefind.plans.search import Search, derive

WORDS = {"rank": "rank", "share": "share", "dev": "deviation from the mean", "prev": "change from the one before", "gap_top": "gap to the largest"}


def render(findings: DataFrame) -> DataFrame:
    """Adds text: one sentence a finding."""
    where = F.when(F.size("cell") > 0, F.concat(F.lit("Where "), F.array_join(F.transform(F.array_sort(F.map_entries("cell")), lambda e: F.concat(e["key"], F.lit(" is "), e["value"])), " and "), F.lit(", "))).otherwise(F.lit(""))
    steps = F.split("chain", ">")
    for name, words in WORDS.items():
        steps = F.transform(steps, _spoken(name, words))
    phrase = F.array_join(F.reverse(steps), " of the ")
    what = (
        F.when(F.col("type") == "first", F.concat(F.col("axis"), F.lit(" "), F.col("subject"), F.lit(" stands out as the highest by ")))
        .when(F.col("type") == "last", F.concat(F.col("axis"), F.lit(" "), F.col("subject"), F.lit(" stands out as the lowest by ")))
        .otherwise(F.concat(F.lit("there is a "), F.col("direction"), F.lit(" trend over "), F.col("axis"), F.lit(" in ")))
    )
    tail = F.format_string(" (score %.2f = weight %.2f x significance %.2f).", "score", "weight", "significance")
    return findings.withColumn("text", F.concat(where, what, phrase, tail))


def _spoken(name: str, words: str):
    return lambda s: F.when(s.startswith(name + "@"), F.concat(F.lit(words + " across "), F.substring_index(s, "@", -1))).otherwise(s)


def series_of(search: Search, cell: dict[str, int], axis: str, chain: Chain) -> DataFrame:
    """member (code), value (its name), raw (the plain aggregate), derived (the chain's value), of one peer set."""
    index = {d.name: i for i, d in enumerate(search.enc.dims)}
    a = index[axis]
    cube = search.cube.where(F.col(search.codes[a]) != 0)
    # what the chain's steps range over must stay whole
    for name, code in cell.items():
        if index[name] not in chain.dims:
            cube = cube.where(F.col(search.codes[index[name]]) == code)
    open_dims = [i for n, i in index.items() if n not in cell and i != a]
    for i in open_dims:
        cube = cube.where(F.col(search.codes[i]) == 0)
    raw = cube.select("gid", *search.codes, F.col("v").alias("raw"))
    own = derive(cube, search.enc, [chain]).drop("chain").join(raw, ["gid", *search.codes])
    rows = members(own, search.codes, [a])
    for name, code in cell.items():
        rows = rows.where(F.col(search.codes[index[name]]) == code)
    names = search.enc.domains[a].select(F.col("code").alias("member"), F.col("value").cast("string").alias("name"))
    return rows.join(names, "member").select("member", "name", "raw", F.col("value").alias("derived")).orderBy("member")
