"""Places at one spot have the same posts around them, so one of them is mined for all.

A set of places has the counts of its set of spots; sets are told apart again at the end.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..plans import small, store
from .supports import set_key


@dataclass
class Spots:
    """members (spot, place_id), a spot named by its least place; the places that name one; how many places and spots."""

    members: DataFrame
    places: DataFrame
    n_places: int
    n: int

    @property
    def shared(self) -> bool:
        return self.n < self.n_places

    def of(self, rows: DataFrame) -> DataFrame:
        """rows (spot's place_id, ...) for each place of the spot."""
        if not self.shared:
            return rows
        m = small(self.members.withColumnRenamed("place_id", "_p"), self.n_places)
        return rows.join(m, rows["place_id"] == m["spot"]).drop("place_id", "spot").withColumnRenamed("_p", "place_id").select(*rows.columns)

    def expand(self, sets: DataFrame, m: int, by: tuple[str, ...] = ()) -> DataFrame:
        """sets (set_key, size, place_set, ..., and by) of spots as all sets of up to m places at just these spots."""
        if not self.shared:
            return sets
        rest = [c for c in sets.columns if c not in ("set_key", "size", "place_set")]
        of = self.members.groupBy("spot").agg(F.sort_array(F.collect_list("place_id")).alias("ids"))
        named = sets.select(*rest, F.col("place_set").alias("_spots")).withColumn("_s", F.explode("_spots"))
        named = named.join(small(of, self.n), F.col("_s") == F.col("spot")).withColumn("_own", F.transform("ids", lambda p: F.struct(p.alias("p"), F.col("_s").alias("s"))))
        key = ["_spots", *by]
        carried = [F.first(c).alias(c) for c in rest if c not in by]
        open_ = named.groupBy(*key).agg(F.array_sort(F.flatten(F.collect_list("_own"))).alias("_all"), *carried)
        open_ = open_.withColumn("_set", F.filter("_all", lambda x: F.lit(False)))
        found = None
        for i in range(1, m + 1):
            after = F.filter("_all", lambda x: (F.size("_set") == 0) | (x["p"] > F.element_at(F.transform("_set", lambda y: y["p"]), -1))) if i > 1 else F.col("_all")
            open_ = open_.withColumn("_x", F.explode(after)).withColumn("_set", F.array_append("_set", F.col("_x"))).drop("_x")
            seen = F.size(F.array_distinct(F.transform("_set", lambda y: y["s"])))
            open_ = open_.where(F.size("_spots") - seen <= m - i)
            whole = open_.where(seen == F.size("_spots"))
            found = whole if found is None else found.unionByName(whole)
        ids = F.transform("_set", lambda y: y["p"])
        out = found.select(*rest, set_key(ids).alias("set_key"), F.size("_set").cast("int").alias("size"), ids.alias("place_set"))
        return out.select(*sets.columns)

    def sizes(self, sets: DataFrame, m: int) -> DataFrame:
        """sets (place_set of spots, ...) with size, a row for each size that their sets of places have; the sets are not formed."""
        if not self.shared:
            return sets.withColumn("size", F.size("place_set"))
        many = self.members.groupBy("spot").agg(F.count("*").alias("_n"))
        each = sets.withColumn("_s", F.explode("place_set")).join(small(many, self.n), F.col("_s") == F.col("spot"))
        rest = [F.first(c).alias(c) for c in sets.columns if c not in ("place_set", "size")]
        most = each.groupBy("place_set").agg(F.sum("_n").alias("_n"), *rest)
        return most.withColumn("size", F.explode(F.sequence(F.size("place_set"), F.least(F.col("_n"), F.lit(m)).cast("int")))).drop("_n")


def of(places: DataFrame) -> Spots:
    """The spots of the places; a place at several positions shares a spot only with places at all of these."""
    known = places.where("place_id is not null and x is not null and y is not null")
    at = known.groupBy("place_id").agg(F.array_sort(F.collect_set(F.struct("x", "y"))).alias("at"))
    members = store(at.select(F.min("place_id").over(W.partitionBy("at")).alias("spot"), "place_id"))
    row = members.agg(F.count("*").alias("places"), F.count_distinct("spot").alias("spots")).first()
    names = members.select(F.col("spot").alias("place_id")).distinct()
    few = places.join(small(names, row["spots"]), "place_id", "left_semi") if row["spots"] < row["places"] else places
    return Spots(members, small(few, 9 * row["spots"]), row["places"], row["spots"])  # a join by distance sends a place to nine cells
