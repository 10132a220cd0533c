"""Exact nearest neighbours: grid cells over the Voronoi tessellation, padded to one length, one fetch a query."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import codec
from ..functions.geometry import cell_expr, dist2
from ..functions.residues import Keys, make_keys, request
from . import client, server, shape, voronoi
from .baseline import BROADCAST_QUERIES
from .ranking import reliable


@dataclass
class GridIndex:
    """``contents`` is cell_row, cell_col, poi_id, qx, qy; the matrix has ``rows`` x ``cols`` cells, index cell_col * g + cell_row."""

    g: int
    pmax: int
    rows: int
    cols: int
    contents: DataFrame

    @property
    def m(self) -> int:
        return 64 * self.pmax

    def place(self, df: DataFrame) -> DataFrame:
        at = f"(cell_col * {self.g} + cell_row)"
        return df.withColumn("row", F.expr(f"cast({at} % {self.rows} as int)")).withColumn("col", F.expr(f"cast({at} div {self.rows} as int)"))

    def objects(self) -> DataFrame:
        """row, col, obj: the POIs of each cell, padded with zeros to the fullest cell."""
        packed = self.contents.groupBy("cell_row", "cell_col").agg(F.sort_array(F.collect_list(F.struct("poi_id", codec.encode(F.col("qx"), F.col("qy")).alias("o")))).alias("o"))
        text = F.rpad(F.array_join(F.transform("o", lambda x: F.hex(x["o"])), ""), self.m // 4, "0")
        return self.place(packed.withColumn("obj", F.unhex(text))).select("row", "col", "obj")

    def slots(self) -> DataFrame:
        """row, col, obj: the same objects cut into records, record k of row r in row r * pmax + k; dummies are left out.

        Bits are multiplied apart, so the server may take them in any rows: these are many even where the shape has one
        or two, and can be dealt to many tasks.
        """
        order = Window.partitionBy("cell_row", "cell_col").orderBy("poi_id")
        numbered = self.place(self.contents.withColumn("_k", F.row_number().over(order) - 1))
        return numbered.select((F.col("row") * self.pmax + F.col("_k")).cast("int").alias("row"), "col", codec.encode(F.col("qx"), F.col("qy")).alias("obj"))


def build_grid(pois: DataFrame, g: int, shape_kind: str = "rect", contents: str = "owners") -> GridIndex:
    """Cells hold their Voronoi owners (all POIs of a site), or with ``contents='enclosed'`` the POIs inside."""
    spark = pois.sparkSession
    if contents == "owners":
        pois = reliable(pois.select("poi_id", "qx", "qy"))  # read for the owners and for what stands at their places
        own = voronoi.owners(voronoi.grid_boxes(spark, g), pois, ["cell_row", "cell_col"])
        held = own.select("cell_row", "cell_col", "qx", "qy").join(pois, ["qx", "qy"])
    else:
        held = pois.withColumn("cell_row", F.expr(cell_expr("qy", str(g)))).withColumn("cell_col", F.expr(cell_expr("qx", str(g))))
    held = reliable(held.select("cell_row", "cell_col", "poi_id", "qx", "qy"))
    pmax = int(held.groupBy("cell_row", "cell_col").agg(F.count(F.lit(1)).alias("c")).agg(F.max("c")).first()[0] or 0)
    n = g * g
    rows, cols = shape.best(n, 64 * pmax) if shape_kind == "rect" and pmax else (g, g)
    return GridIndex(g, pmax, rows, cols, held)


def nn_grid(index: GridIndex, queries: DataFrame, mode: str = "private", k_bits: int = 256, seed: int = 1, keys: Keys | None = None) -> DataFrame:
    """The exact nearest POI of each user, by one fetch of the user's cell.

    Private answers are (query_id, qx, qy, d2), read off the fetched cell alone; ``mode='clear'`` gives
    (query_id, poi_id, d2).
    """
    at = queries.withColumn("cell_row", F.expr(cell_expr("qy", str(index.g)))).withColumn("cell_col", F.expr(cell_expr("qx", str(index.g))))
    user = at.select("query_id", "cell_row", "cell_col", F.col("qx").alias("ux"), F.col("qy").alias("uy"))
    if mode == "clear":
        # of the POIs at one place the lowest answers; users are few against POIs, so cells are not brought together
        places = index.contents.groupBy("cell_row", "cell_col", "qx", "qy").agg(F.min("poi_id").alias("poi_id"))
        asking = reliable(user)
        side = F.broadcast(asking) if asking.count() <= BROADCAST_QUERIES else asking
        pairs, named = places.join(side, ["cell_row", "cell_col"]), ["poi_id"]
    else:
        keys, named = keys or make_keys(k_bits, seed), ["qx", "qy"]
        placed = index.place(user).collect()  # the users' own side
        mine = queries.sparkSession.createDataFrame([(r["query_id"], r["row"]) for r in placed], "query_id long, _row int")
        wanted = [(r["query_id"], request(keys, index.cols, r["col"], seed + i)) for i, r in enumerate(placed)]
        batch = max(1, server.BROADCAST_BYTES // (index.cols * ((keys.bits + 7) // 8)))
        dealt = server.arranged(index.slots()) if len(wanted) <= batch else reliable(server.arranged(index.slots()))
        got = None
        for i in range(0, max(1, len(wanted)), batch):
            replies = server.product(dealt, dict(wanted[i : i + batch]), keys.n, ready=True)
            own = replies.join(F.broadcast(mine), "query_id").where(F.expr(f"row div {index.pmax} = _row"))
            part = client.decode_objects(own, keys)
            got = part if got is None else got.unionByName(part)
        points = got.select("query_id", codec.decode_x(F.col("obj")).alias("qx"), codec.decode_y(F.col("obj")).alias("qy")).where("qx <> 0")
        pairs = user.join(points, "query_id")
    best = pairs.withColumn("d2", dist2(F.col("qx"), F.col("qy"), F.col("ux"), F.col("uy"))).groupBy("query_id").agg(F.min(F.struct("d2", *named)).alias("b"))
    return best.select("query_id", *[f"b.{c}" for c in named], "b.d2")


def range_grid(index: GridIndex, boxes: DataFrame) -> DataFrame:
    """(box_id, poi_id) for boxes(box_id, xlo, ylo, xhi, yhi) on a grid of enclosed POIs: one fetch a touched cell."""
    g = index.g
    span = lambda lo, hi: F.explode(F.sequence(F.expr(cell_expr(lo, str(g))), F.expr(cell_expr(hi, str(g)))))
    touched = boxes.withColumn("cell_col", span("xlo", "xhi")).withColumn("cell_row", span("ylo", "yhi"))
    hit = touched.join(index.contents, ["cell_row", "cell_col"])
    return hit.where("qx between xlo and xhi and qy between ylo and yhi").select("box_id", "poi_id")
