"""Help for an overloaded site: pages of its unsorted rows go to sites that are done."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.order import numbered
from ..sources.materialise import materialise
from ..spec import POS, SITE
from .runs import ROW_BITS


def site_loads(placed: DataFrame) -> DataFrame:
    return placed.groupBy(SITE).agg(F.count("*").alias("n_rows"))


def redistribute(placed: DataFrame, page_rows: int, sites: int) -> DataFrame:
    """placed with the site that processes each row: pages beyond the even share move to sites below it.

    A page is what a site has among page_rows rows that follow each other in a partition of placed; whole pages
    move, and helpers' rows belong to the helpers' runs from here on. Pages of overloaded sites are numbered by a
    distributed sort, and moves are stretches of these numbers: the driver holds a row for each site and for each
    stretch, whatever the number of pages.
    """
    ids = F.monotonically_increasing_id()
    at = {"_split": F.shiftright(ids, ROW_BITS), "_page": F.floor(ids.bitwiseAND((1 << ROW_BITS) - 1) / page_rows)}
    paged = materialise(placed.withColumns(at), "placed")
    loads = dict.fromkeys(range(sites), 0) | {r[SITE]: r["n_rows"] for r in site_loads(paged).collect()}
    over = [s for s, n in loads.items() if n > -(-sum(loads.values()) // sites)]
    if not over:
        return paged.drop(*at)
    pages = numbered(paged.where(F.col(SITE).isin(over)).select(SITE, *at).distinct(), [F.col(SITE), F.col("_split"), F.col("_page")])
    spans = {r[SITE]: (r["lo"], r["hi"]) for r in pages.groupBy(SITE).agg(F.min(POS).alias("lo"), F.max(POS).alias("hi")).collect()}
    moves = hand_over(loads, spans)
    target = F.broadcast(placed.sparkSession.createDataFrame(moves, "first long, last long, helper int"))  # a few rows for each site
    moved = pages.join(target, F.col(POS).between(F.col("first"), F.col("last"))).select(SITE, *at, "helper")
    return paged.join(moved, [SITE, *at], "left").withColumn(SITE, F.coalesce("helper", SITE)).select(*placed.columns)


def hand_over(loads: dict[int, int], spans: dict[int, tuple[int, int]]) -> list[tuple[int, int, int]]:
    """(first, last, helper): the last pages of sites above the even share go, in turn, to those below.

    loads: rows of each site; spans: numbers of the first and the last page of the sites above.
    """
    share = sum(loads.values()) / len(loads)
    room = [[s, share - n] for s, n in sorted(loads.items()) if n < share]
    moves, turn = [], 0
    for s, (lo, hi) in sorted(spans.items()):
        page = loads[s] / (hi - lo + 1)  # rows of one, on the mean
        surplus, given, begin = loads[s] - share, 0.0, lo + round(share / page)
        while turn < len(room) and given < surplus - 1e-9:
            some = min(room[turn][1], surplus - given)
            given += some
            room[turn][1] -= some
            end = hi if given >= surplus - 1e-9 else lo + round((share + given) / page) - 1
            if end >= begin:
                moves.append((begin, end, room[turn][0]))
                begin = end + 1
            turn += room[turn][1] <= 1e-9
    return moves
