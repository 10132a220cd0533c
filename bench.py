"""Headline queries, timed; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from privnn import workloads
from privnn.functions import residues
from privnn.operators import approx, baseline, buckets, client, exact, server
from privnn.operators.ranking import reliable
from privnn.sources import poi

os.environ["PYTHONPATH"] = os.pathsep.join([os.path.dirname(os.path.abspath(__file__)), *filter(None, [os.environ.get("PYTHONPATH")])])
SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    took: dict[str, float] = {}

    def timed(name, f):
        started = time.perf_counter()
        out = f()
        took[name] = round(time.perf_counter() - started, 3)
        return out

    # the paper's own scale: 62,000 POIs of the skewed set, 1,000 askers
    pois, asks = reliable(poi.poi_set(spark, SF, "poi_skew", 62_000)), reliable(poi.query_set(spark, SF, "poi_skew"))
    baseline.nn_pruned(pois, asks).count()  # warms the workers up
    timed("nn_pruned_1000", lambda: baseline.nn_pruned(pois, asks).count())
    hb = timed("hb_build", lambda: (lambda ix: (reliable(ix.matrix), ix)[1])(buckets.build_hilbert(pois)))
    timed("kb_build", lambda: buckets.build_kd(pois).matrix.count())
    timed("rb_build", lambda: buckets.build_rtree(pois).matrix.count())
    timed("hb_nn_clear_1000", lambda: approx.nn(hb, asks, "clear").count())
    ready = reliable(server.arranged(hb.objects()))
    for k in (256, 768, 1280):
        took[f"hb_server_k{k}"] = round(workloads.server_seconds(ready, hb.t, k), 3)
    took["hb_server_blocks_k768"] = round(workloads.server_seconds(ready, hb.t, 768, "blocks"), 3)
    timed("hb_private_nn_k768", lambda: approx.nn(hb, asks.limit(1), "private", k_bits=768).collect())
    gx = timed("gx_build_g60", lambda: exact.build_grid(pois, 60))
    timed("gx_nn_clear_1000", lambda: exact.nn_grid(gx, asks, "clear").count())
    slots = reliable(server.arranged(gx.slots()))
    took["gx_server_k768"] = round(workloads.server_seconds(slots, gx.cols, 768), 3)
    took["gx_server_blocks_k768"] = round(workloads.server_seconds(slots, gx.cols, 768, "blocks"), 3)
    timed("gx_private_nn_k768", lambda: exact.nn_grid(gx, asks.limit(1), "private", 768).collect())
    one = reliable(server.arranged(slots, 1))
    took["gx_server_k768_one_part"] = round(workloads.server_seconds(one, gx.cols, 768, repeats=1), 3)
    keys = residues.make_keys(768, 1)
    timed("client_request_k768", lambda: residues.request(keys, hb.t, 0, 1))
    mine = reliable(server.product(slots, {0: residues.request(keys, gx.cols, 0, 1)}, keys.n, ready=True).where(f"row < {gx.pmax}"))
    timed("client_decode_gx_k768", lambda: client.decode_bits(mine, keys).agg({"value": "sum"}).collect())
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": SF.rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
