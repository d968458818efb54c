"""The logical object everything works on: an ordered chain of equi-joins over tables that are cut over sites."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WEIGHT = "decimal(38,12)"


@dataclass(frozen=True)
class Link:
    """One table: its key to the table on its left (in) and on its right (out), what identifies a row, and the columns to return."""

    name: str
    df: DataFrame
    in_keys: tuple[str, ...] = ()
    out_keys: tuple[str, ...] = ()
    rid: tuple[str, ...] = ()
    values: tuple[str, ...] = ()
    where: tuple[Column | str, ...] = ()

    def rid_text(self) -> Column:
        """A text that orders the rows; dates as days, so that engines agree."""
        kinds = dict(self.df.dtypes)
        part = lambda c: (F.to_date(c) if kinds[c].startswith(("timestamp", "date")) else F.col(c)).cast("string")
        return F.concat_ws("|", *(part(c) for c in self.rid))

    def rows(self) -> DataFrame:
        """ik, ok (null where the chain ends), rid, site and the value columns; rows that can't join are gone, filters are pushed."""
        df = self.df
        for cond in self.where:
            df = df.filter(cond)
        for k in (*self.in_keys, *self.out_keys):
            df = df.filter(F.col(k).isNotNull())
        key = lambda ks: F.lit(None).cast("long") if not ks else F.col(ks[0]) if len(ks) == 1 else F.struct(*ks)
        site = F.col("site").cast("int") if "site" in df.columns else F.lit(0)
        return df.select(key(self.in_keys).alias("ik"), key(self.out_keys).alias("ok"), self.rid_text().alias("rid"), site.alias("site"), *self.values)


@dataclass(frozen=True)
class JoinChain:
    links: tuple[Link, ...]
    after: tuple[Column | str, ...] = field(default=())

    @classmethod
    def of(cls, *links: Link) -> JoinChain:
        for a, b in zip(links, links[1:]):
            if len(a.out_keys) != len(b.in_keys) or not a.out_keys:
                raise ValueError(f"{a.name} and {b.name} have no matching keys")
        for x in links:
            missing = {*x.in_keys, *x.out_keys, *x.rid, *x.values} - set(x.df.columns)
            if missing or not x.rid:
                raise ValueError(f"{x.name} lacks {sorted(missing) or 'a row id'}")
        names = [c for x in links for c in x.values]
        if len(names) != len(set(names)):
            raise ValueError("two tables return columns of one name; rename them first")
        return cls(tuple(links))

    def where(self, table: str, cond: Column | str) -> JoinChain:
        """A condition on one table, applied at the sites before any weight is made."""
        return replace(self, links=tuple(replace(x, where=(*x.where, cond)) if x.name == table else x for x in self.links))

    def where_after(self, cond: Column | str) -> JoinChain:
        """A condition over several tables, applied to the sample: still uniform over what qualifies, but with fewer rows."""
        return replace(self, after=(*self.after, cond))

    def reversed(self) -> JoinChain:
        """The chain read from the other end; its join and so its sample's distribution are the same."""
        return replace(self, links=tuple(replace(x, in_keys=x.out_keys, out_keys=x.in_keys) for x in reversed(self.links)))

    def columns(self) -> list[str]:
        return [c for x in self.links for c in x.values]


def best_orientation(chain: JoinChain) -> tuple[JoinChain, dict[str, int]]:
    """The direction in which fewer distinct keys are sent; counts are approximate and one pass over the key columns."""
    cost = {}
    for name, c in (("forward", chain), ("backward", chain.reversed())):
        counts = [x.rows().agg(F.approx_count_distinct("ik").alias("n")).first()["n"] for x in c.links[1:]]
        cost[name] = sum(counts)
    return (chain if cost["forward"] <= cost["backward"] else chain.reversed()), cost
