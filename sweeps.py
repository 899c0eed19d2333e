"""Parameter sweeps at $BENCH_SF_DIR: k across the buffer, bins, update batches, number of tasks; one JSON line.

Each entry has seconds and the rows that reach the final rank, so the shapes can be
read without the size of this box: bench.py has the headline queries.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from strataset.functions import kernels
    from strataset.methods import synopses
    from strataset.model import SynopsisSpec
    from strataset.plans import queries as q
    from strataset.plans.simulate import simulate, update_batch

    out: dict[str, dict] = {}

    def measured(name, make):
        began = time.time()
        rows = make()
        out[name] = {"sec": round(time.time() - began, 2), "rows": rows}

    def spec_of(stratum, k):
        return SynopsisSpec([stratum], None, q.LI, k, "sample", 7)

    def laid_out(m):
        return synopses.layout(q.li(spark, SF, w1=q.strata(362, True), w4=q.strata(400, False)).repartitionById(m, q.split_of(q.LI, m)), q.split_of(q.LI, m))

    def coord(table, splits, spec, bins=10):
        job = synopses.Coordinator(table, spec, bins).run(synopses.waves_of(splits, 2, 3.0, 7))
        return job.sent().count()

    def spilled(table, spec, memory):
        """Rows a local cut sends on when it may hold only `memory` rows."""
        rows = spec.weigh(table)
        return rows.mapInArrow(kernels.local_cut(spec.k, max(1, memory // 4)), rows.schema).count()

    table, splits = laid_out(16)
    n = table.count()
    for k in (1, 10, 100, 1000):  # W7: a buffer of n / 600 rows
        for stratum in ("w1", "w4"):
            measured(f"w7_localk_{stratum}_k{k}", lambda: spilled(table, spec_of(stratum, k), n // 600))  # noqa: B023
            measured(f"w7_coord_{stratum}_k{k}", lambda: coord(table, splits, spec_of(stratum, k)))  # noqa: B023
    for bins in (2, 10, 50, 250):  # W9
        for stratum in ("w1", "w4"):
            measured(f"w9_bins{bins}_{stratum}", lambda: coord(table, splits, spec_of(stratum, 100), bins))  # noqa: B023
    rows = spec_of("w4", 10).weigh(table).where("w4 < 40").select("gkey", "split", "w", F.concat_ws("|", *q.LI).alias("ref")).orderBy("ref").toPandas()  # W10: a tenth of the groups, on the simulator
    groups = [[g["w"].tolist() for _, g in x.groupby("split")] for _, x in rows.groupby("gkey")]
    least = round(update_batch(500_000, 90_000))
    for batch in (least, 5 * least):
        for push in (True, False):
            runs = [simulate(x, 10, batch=batch, push=push) for x in groups]
            out[f"w10_batch{batch}_{'push' if push else 'pull'}"] = {f: round(sum(r[f] for r in runs) / len(runs), 1) for f in ("messages", "shipped")}
    for m in (4, 16, 80):  # W12
        table, splits = laid_out(m)
        measured(f"w12_localk_m{m}", lambda: table.groupBy("split", "w4").count().agg(F.sum(F.least("count", F.lit(10)))).first()[0])  # noqa: B023
        measured(f"w12_coord_m{m}", lambda: coord(table, splits, spec_of("w4", 10)))  # noqa: B023
    print(json.dumps({"metric": "sweeps", "sf": SF.rsplit("sf", 1)[-1], "rows": n, "sweeps": out}))


if __name__ == "__main__":
    main()
