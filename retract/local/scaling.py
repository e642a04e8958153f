"""One removal of many users from a stored CF model in a session of its own: python -m retract.local.scaling SF_DIR KIND WORKERS REPEATS REMOVALS prints one JSON line.

Each repeat is a whole request: the users' changes are written, checked against the cells they touch, and published. Every request has other users, so each is applied to the state that the ones before left; the state is
folded in between, outside the measured time. Rows of the users are read beforehand, as they come with a request."""

from __future__ import annotations

import json
import sys
import tempfile

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from retract.functions.lineage import cut
from retract.operators import cf, measures, stored
from retract.sources import tables as T


def main(sf_dir: str, kind: str, workers: int, repeats: int, removals: int) -> dict:
    with tempfile.TemporaryDirectory() as folder:
        spark = (
            SparkSession.builder.master(f"local[{workers}]").config("spark.sql.shuffle.partitions", str(2 * workers)).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false")
            .config("spark.checkpoint.dir", f"{folder}/shared").config("spark.ui.showConsoleProgress", "false").getOrCreate()
        )
        spark.sparkContext.setLogLevel("ERROR")
        h = T.interactions(spark, sf_dir, kind)
        if kind == "tokens":
            known = h.groupBy("item_id").agg(F.count(F.lit(1)).alias("n")).where("n >= 5").select("item_id")
            h = h.join(known, "item_id", "left_semi")
        h = cut(h)
        model = stored.StoredCF(spark, f"{folder}/model", cf.CFParams(user_cut=500 if kind == "tokens" else None), 8)
        model.learn(h)
        ids = T.withdrawals(h, min(repeats * removals, h.select("user_id").distinct().count() - 1))
        seconds = []
        for k in range(max(1, min(repeats, len(ids) // removals))):
            own = cut(h.where(F.col("user_id").isin(ids[k * removals : (k + 1) * removals])))
            seconds += measures.timed(lambda n: model.forget(f"request-{n}", own), [k])  # noqa: B023
            model.compact()
        spark.stop()
    return {"kind": kind, "workers": workers, "removals": removals, "requests": len(seconds)} | {k: round(v, 3) for k, v in measures.quantiles(seconds).items()}


if __name__ == "__main__":
    print(json.dumps(main(sys.argv[1], sys.argv[2], *map(int, sys.argv[3:6]))))
