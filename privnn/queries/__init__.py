"""All queries of the library by name, and the DuckDB text that checks them."""

from . import costs, figures, nearest, surround  # noqa: F401
from .registry import ORACLES, QUERIES  # noqa: F401


def flagship(spark, sf_dir):
    """(query_id, poi_id, d2, error, disclosed) of the Hilbert bucket method on the uniform set."""
    from ..operators import approx, baseline, buckets, measures
    from ..sources import poi

    pois, asks = poi.poi_set(spark, sf_dir, "poi_uniform"), poi.query_set(spark, sf_dir, "poi_uniform")
    index = buckets.build_hilbert(pois)
    got = approx.nn(index, asks, "clear")
    seen = measures.disclosed(index.matrix, approx.choose_column(index, asks).select("query_id", "col"))
    error = measures.error(got, baseline.nn_brute(pois, asks))
    return got.join(error, "query_id").join(seen.select("query_id", "distinct").withColumnRenamed("distinct", "disclosed"), "query_id")
