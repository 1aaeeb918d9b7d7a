"""Higher-order maintenance of the running aggregate view, in two settings; both are our reading of two labels.

``fixed``: only part prices change. The one auxiliary view, links of the
category's devices by (part, device), turns a price change into a change of sums
and needs no upkeep. ``streams``: any table may change. Then every table's change
needs auxiliaries of its own: that one for prices; price sums per device over all
its links for devices; the category's devices and the priced parts by key for
links; and all links by part or device for the upkeep of the others.

Auxiliaries are built once, when the view is defined, and stored. A batch reads
them and the view, never a base table, and leaves both as they are afterwards;
tables of a batch are taken one after another, each change against auxiliaries
that already hold the tables before it.
"""

from __future__ import annotations

from collections.abc import Callable, Mapping
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keydelta.delta.model import POST, PRE

CATEGORY = "1-URGENT"


@dataclass(frozen=True)
class Auxiliaries:
    """by_link: pid, did of the category's links. The rest, for streams only: by_device: did, total, priced, links over
    all devices; chosen: did of the category; parts: pid, price; links: pid, did."""

    by_link: DataFrame
    by_device: DataFrame | None = None
    chosen: DataFrame | None = None
    parts: DataFrame | None = None
    links: DataFrame | None = None

    def stored(self, store: Callable[[DataFrame], DataFrame]) -> Auxiliaries:
        return Auxiliaries(*[None if f is None else store(f) for f in (self.by_link, self.by_device, self.chosen, self.parts, self.links)])


def build(bases: Mapping[str, DataFrame], streams: bool) -> Auxiliaries:
    """The auxiliaries of tables part_k, device and link, at view-definition time."""
    chosen = bases["device"].where(F.col("category") == CATEGORY).select("did")
    links = bases["link"].select(F.col("lpid").alias("pid"), F.col("ldid").alias("did"))
    by_link = links.join(chosen, "did").select("pid", "did")
    if not streams:
        return Auxiliaries(by_link)
    parts = bases["part_k"].select("pid", "price")
    return Auxiliaries(by_link, _sums(links.join(parts, "pid").withColumn("sign", F.lit(1))), chosen, parts, links)


def _sums(rows: DataFrame) -> DataFrame:
    """did, total, priced, links of rows (did, price, sign)."""
    one = F.col("sign").cast("long")
    return rows.groupBy("did").agg(
        F.sum(F.coalesce("price", F.lit(0)) * F.col("sign")).alias("total"), F.sum(F.when(F.col("price").isNotNull(), one).otherwise(0)).alias("priced"), F.sum(one).alias("links")
    )


def _added(sums: DataFrame, change: DataFrame) -> DataFrame:
    """Sums per device plus signed changes of them; devices without links go."""
    both = sums.select("did", "total", "priced", "links").unionByName(change)
    out = both.groupBy("did").agg(F.sum("total").alias("total"), F.sum("priced").alias("priced"), F.sum("links").alias("links"))
    return out.where("links > 0").withColumn("total", F.col("total").cast(sums.schema["total"].dataType))


def _moved(rows: DataFrame, gone: DataFrame, come: DataFrame, on: list[str]) -> DataFrame:
    return rows.join(gone.select(*on), on, "left_anti").unionByName(come.select(*rows.columns))


def _prices(net: DataFrame) -> DataFrame:
    """pid, price, sign: old prices out, new ones in."""
    old = net.where("op <> 'I'").select("pid", F.col(PRE + "price").alias("price"), F.lit(-1).alias("sign"))
    return old.unionByName(net.where("op <> 'D'").select("pid", F.col(POST + "price").alias("price"), F.lit(1).alias("sign")))


@dataclass(frozen=True)
class HigherOrder:
    """The stored view (did, total, priced, links) and its auxiliaries."""

    view: DataFrame
    aux: Auxiliaries
    streams: bool

    def maintain(self, nets: Mapping[str, DataFrame], store: Callable[[DataFrame], DataFrame] = lambda df: df) -> HigherOrder:
        """View and auxiliaries after a batch of net changes."""
        if not self.streams and set(nets) - {"part_k"}:
            raise ValueError(f"{sorted(nets)} change, but only part prices were expected to")
        view, aux = self.view, self.aux
        if (net := nets.get("part_k")) is not None:
            prices = _prices(net)
            view = _added(view, _sums(prices.join(aux.by_link, "pid")))
            if self.streams:
                now = net.where("op <> 'D'").select("pid", F.col(POST + "price").alias("price"))
                aux = replace(aux, by_device=_added(aux.by_device, _sums(prices.join(aux.links, "pid"))), parts=_moved(aux.parts, net, now, ["pid"]))
        if (net := nets.get("device")) is not None:
            was, is_ = F.coalesce(F.col(PRE + "category") == CATEGORY, F.lit(False)), F.coalesce(F.col(POST + "category") == CATEGORY, F.lit(False))
            turned = net.select("did", (is_.cast("int") - was.cast("int")).alias("sign")).where("sign <> 0")
            signed = turned.join(aux.by_device, "did").select("did", *[(F.col(c) * F.col("sign")).alias(c) for c in ("total", "priced", "links")])
            left, came = turned.where("sign < 0"), turned.where("sign > 0")
            view = _added(view, signed)
            aux = replace(aux, chosen=_moved(aux.chosen, left, came, ["did"]), by_link=_moved(aux.by_link, left, aux.links.join(came, "did"), ["did"]))
        if (net := nets.get("link")) is not None:
            turned = net.where("op <> 'U'").select(F.col("lpid").alias("pid"), F.col("ldid").alias("did"), F.when(F.col("op") == "I", 1).otherwise(-1).alias("sign"))
            priced = turned.join(aux.parts, "pid")
            left, came = turned.where("sign < 0"), turned.where("sign > 0")
            view = _added(view, _sums(priced.join(aux.chosen, "did")))
            aux = replace(
                aux, by_device=_added(aux.by_device, _sums(priced)), links=_moved(aux.links, left, came, ["pid", "did"]),
                by_link=_moved(aux.by_link, left, came.join(aux.chosen, "did"), ["pid", "did"]),
            )
        return HigherOrder(store(view), aux.stored(store) if self.streams else aux, self.streams)

    def costs(self) -> DataFrame:
        """did, cost: sums of nulls alone are null."""
        return self.view.select("did", F.when(F.col("priced") > 0, F.col("total")).alias("cost"))


def define(bases: Mapping[str, DataFrame], streams: bool, store: Callable[[DataFrame], DataFrame] = lambda df: df) -> HigherOrder:
    """View and auxiliaries, computed from the base tables once."""
    aux = build(bases, streams).stored(store)
    rows = aux.by_link.join(bases["part_k"].select("pid", "price"), "pid").withColumn("sign", F.lit(1))
    return HigherOrder(store(_sums(rows)), aux, streams)
