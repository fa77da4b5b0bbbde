"""The catalogue world: people, pages, accounts and follows planted by key arithmetic on the star schema.

It checks computations. Its constants were chosen with the published proportions in view, so its accuracies are no
evidence for or against a method.
"""

from __future__ import annotations

import functools
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from identity_link.functions.names import squash
from identity_link.operators import graphs
from identity_link.operators.relational import few
from identity_link.sources.tables import load_table, stored


@dataclass(frozen=True)
class Catalogue:
    spark: SparkSession
    sf_dir: str
    thin: bool = True
    stored: bool = False

    def _kept(self, df: DataFrame) -> DataFrame:
        """With ``stored`` a table of the world is written once, as a user's tables would be, instead of planted again wherever it is read."""
        if not self.stored:
            return df
        return stored(df)

    def _lines(self, statuses: tuple[str, ...], *columns: str, of: DataFrame | None = None) -> DataFrame:
        """Lines of orders of these statuses, only of the parts in ``of``, if given."""
        orders = load_table(self.spark, self.sf_dir, "orders", ["o_orderkey", "o_orderstatus"]).where(F.col("o_orderstatus").isin(*statuses))
        lines = load_table(self.spark, self.sf_dir, "lineitem", ["l_orderkey", *columns])
        lines = lines if of is None else lines.join(of, "l_partkey")
        return lines.join(orders.select(F.col("o_orderkey").alias("l_orderkey")), "l_orderkey")

    @functools.cached_property
    def _named(self) -> DataFrame:
        part = load_table(self.spark, self.sf_dir, "part", ["p_partkey", "p_name", "p_type", "p_brand", "p_size"])
        kind = F.lower("p_type")
        return part.select(F.col("p_partkey").alias("account_id"), F.concat_ws(" ", "p_name", kind).alias("name"), "p_name", kind.alias("kind"), F.lower(F.regexp_replace("p_brand", "#", "")).alias("alias"), "p_size")

    @functools.cached_property
    def entities(self) -> DataFrame:
        """entity_id, name, authentic: of the parts with one name the one with most lines on web orders."""
        n_lines = self._lines(("O", "F"), "l_partkey").groupBy(F.col("l_partkey").alias("account_id")).agg(F.count(F.lit(1)).alias("n_lines"))
        best = self._named.join(n_lines, "account_id", "left").groupBy("name").agg(F.max(F.struct(F.coalesce("n_lines", F.lit(0)).alias("n"), (-F.col("account_id")).alias("low"))).alias("top"))
        # one row per name: the numbering sorts the catalogue's few names, not its parts
        return self._kept(best.select((F.dense_rank().over(W.orderBy("name")) - 1).cast("long").alias("entity_id"), "name", (-F.col("top.low")).alias("authentic")))

    @functools.cached_property
    def accounts(self) -> DataFrame:
        """account_id, handle, display_name, verified, is_authentic."""
        own = self._named.join(self.entities, "name").where(~((F.col("account_id") == F.col("authentic")) & (F.col("entity_id") % 3 == 2)))
        flat, noun = squash(F.col("name")), F.split_part("p_name", F.lit(" "), F.lit(2))
        v, u = (F.col("account_id") * 37 + 11) % 100, (F.col("account_id") * 53 + 29) % 100
        name = F.when(v < 79, F.col("name")).when(v < 83, F.concat("kind", F.lit(", "), "p_name")).when(v < 87, flat).when(v < 91, F.concat(flat, "p_size")).when(v < 97, F.concat(F.left("p_name", F.lit(1)), noun)).otherwise(F.col("alias"))
        handle = F.when(u < 30, flat).when(u < 50, F.concat(flat, "p_size")).when(u < 85, F.concat(noun, "p_size")).otherwise(F.col("alias"))
        authentic = F.col("account_id") == F.col("authentic")
        return self._kept(own.select("account_id", handle.alias("handle"), name.alias("display_name"), (authentic & (F.col("entity_id") % 3 == 0)).alias("verified"), authentic.alias("is_authentic")))

    @functools.cached_property
    def queries(self) -> DataFrame:
        return self.entities.select(F.col("entity_id").alias("query_id"), "name")

    @functools.cached_property
    def mentions(self) -> DataFrame:
        own = self.entities.select("entity_id", F.col("authentic").alias("l_partkey"))
        return self._lines(("O", "F"), "l_partkey", of=few(own)).select(F.col("l_orderkey").alias("page_id"), "entity_id").distinct()

    @functools.cached_property
    def web_edges(self) -> DataFrame:
        return self._kept(graphs.build_cooccurrence(self.mentions))

    @functools.cached_property
    def web_adj(self) -> DataFrame:
        return graphs.symmetrise(self.web_edges)

    @functools.cached_property
    def follows(self) -> DataFrame:
        """Distinct (src, dst) between accounts; edges into impostors are thinned unless ``thin`` is off."""
        known = self.accounts.select(F.col("account_id").alias("l_partkey"), "is_authentic")
        lines = self._lines(("F", "P"), "l_partkey", "l_linenumber", of=known)
        # an order's lines meet in its own row: one exchange instead of a self join's two
        x, y = F.struct(F.col("l_partkey").alias("src"), F.col("l_linenumber").alias("i")), F.struct(F.col("l_partkey").alias("dst"), F.col("l_linenumber").alias("j"), "is_authentic")
        pages = lines.groupBy("l_orderkey").agg(F.collect_list(x).alias("xs"), F.collect_list(y).alias("ys"))
        met = pages.select(F.inline("xs"), "ys").select("src", "i", F.inline("ys"))
        kept = (F.col("i") < F.col("j")) & ((F.col("is_authentic") | ((F.col("src") * 31 + F.col("dst") * 17) % 3 == 0)) if self.thin else F.lit(True))
        return self._kept(graphs.build_follows(met.where(kept), "src", "dst"))

    @functools.cached_property
    def truth(self) -> DataFrame:
        return graphs.build_truth(self.entities)
