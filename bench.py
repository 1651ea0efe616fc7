"""Headline benchmark: encoders, the join algorithms on the experiment queries, their baselines and pattern strategies.

Runs on $BENCH_SF_DIR with local[$BENCH_CPUS]; lists are encoded once and read back from Parquet, each join is timed warm: the
first run is dropped, the others averaged, results go to the noop sink. Prints one JSON line. Keys exp1 to exp4 are the
reference's experiments at its size; they aren't in the total, and none is begun after $BENCH_SECONDS.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")

from pyspark.sql import DataFrame, SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
RUNS = int(os.environ.get("BENCH_RUNS", "3"))
NODES = int(os.environ.get("BENCH_NODES", "6300000"))
SECONDS = float(os.environ.get("BENCH_SECONDS", "600"))
ALGORITHMS = ("level_window", "dyadic", "stack_desc", "stack_anc", "sweep_anc", "sweep_desc", "theta")


def main() -> None:
    folder = tempfile.mkdtemp(prefix="bench")
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "8g")
        .config("spark.checkpoint.dir", f"{folder}/checkpoints")
        .config("spark.sql.warehouse.dir", f"{folder}/warehouse")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from treejoin import workloads
    from treejoin.model import REGION
    from treejoin.operators import baselines
    from treejoin.operators.joins import structural_join, theta_pairs
    from treejoin.operators.window_joins import count_descendants
    from treejoin.plans.pattern import match
    from treejoin.sources import markup, relational
    from treejoin.storage import table

    times: dict[str, float] = {}

    begun = time.perf_counter()

    def timed(name: str, make, runs: int = RUNS) -> None:
        if name.startswith("exp") and time.perf_counter() - begun > SECONDS:
            return
        took = []
        for _ in range(runs):
            start = time.perf_counter()
            out = make()
            if isinstance(out, DataFrame):
                out.write.format("noop").mode("overwrite").save()
            took.append(time.perf_counter() - start)
        times[name] = round(sum(took[1:]) / len(took[1:]) if runs > 1 else took[0], 3)

    def stored(name: str, df: DataFrame) -> DataFrame:
        start = time.perf_counter()
        df.repartitionByRange("tag", "doc", "s").sortWithinPartitions("tag", "doc", "s").write.parquet(f"{folder}/{name}")
        times[f"encode_{name}"] = round(time.perf_counter() - start, 3)
        return spark.read.parquet(f"{folder}/{name}")

    org = stored("org", relational.org_forest(spark, SF_DIR))
    html = stored("html", markup.encode_html(table(spark, SF_DIR, "pages")))
    of = lambda nodes, tag: nodes.where(F.col("tag") == tag).select(*REGION)
    for name in ("qs1", "qs2", "qs3", "qs4", "qs5", "qs6"):
        a, d, axis = workloads.ORG_EDGES[name]
        for algorithm in ALGORITHMS:
            timed(f"{name}_{algorithm}", lambda: structural_join(of(org, a), of(org, d), axis=axis, algorithm=algorithm))  # noqa: B023
    for name in ("hs3", "hs4", "hs6"):
        a, d, axis = workloads.HTML_EDGES[name]
        for algorithm in ("level_window", "stack_desc", "stack_anc", "sweep_anc"):
            timed(f"{name}_{algorithm}", lambda: structural_join(of(html, a), of(html, d), axis=axis, algorithm=algorithm))  # noqa: B023
    plain = org.withColumns({"kind": F.lit("elem"), "text": F.lit(None).cast("string"), "attrs": F.create_map().cast("map<string,string>")})
    for name, pattern in (("qc1", "manager/employee/email"), ("qc2", "manager//employee/email")):
        for strategy in ("stitch", "A2", "D2"):
            timed(f"{name}_{strategy}", lambda: match(plain, pattern, strategy))  # noqa: B023
    linked = baselines.with_parents(org)
    linked.write.parquet(f"{folder}/linked")
    linked = spark.read.parquet(f"{folder}/linked")
    for way in ("up", "down"):
        timed(f"qs1_nav_{way}", lambda: getattr(baselines, f"nav_{way}")(linked, of(org, "employee"), of(org, "email"), "child")[0], 2)  # noqa: B023
        timed(f"qs2_nav_{way}", lambda: getattr(baselines, f"nav_{way}")(linked, of(org, "employee"), of(org, "email"))[0], 2)  # noqa: B023
    timed("qs1_cursor_stack", lambda: baselines.cursor_stack(of(org, "employee"), of(org, "email"), "child"), 2)
    ranged = [baselines.ranged_layout(of(org, tag)) for tag in ("employee", "email")]  # an index is made once, before it is used
    timed("qs1_theta_ranged", lambda: theta_pairs(*ranged, "child"), 2)
    timed("qs6_counts_only", lambda: count_descendants(of(org, "manager"), of(org, "employee")))
    for name in ("fk_child_customer_orders", "fk_desc_region_lineitem", "line_word", "day_event"):
        timed(name, lambda: workloads.QUERIES[name](spark, SF_DIR), 2)  # noqa: B023
    # the reference's size: copies of the forest with shifted document ids, 6.3 million nodes
    copies = -(-NODES // org.count())
    wide = org.select(*REGION, "tag").crossJoin(F.broadcast(spark.range(copies).withColumnRenamed("id", "copy")))
    wide = wide.withColumn("doc", F.col("doc") * copies + F.col("copy")).drop("copy")
    wide.write.partitionBy("tag").parquet(f"{folder}/wide")
    wide = spark.read.parquet(f"{folder}/wide")
    for name in ("qs1", "qs2", "qs3", "qs4", "qs5", "qs6"):
        a, d, axis = workloads.ORG_EDGES[name]
        for algorithm in ("level_window", "stack_desc", "stack_anc", "sweep_anc", "sweep_desc"):
            key = f"wide_{name}_{algorithm}" if algorithm in ("level_window", "stack_desc") and name != "qs2" else f"exp3_{name}_{algorithm}"
            timed(key, lambda: structural_join(of(wide, a), of(wide, d), axis=axis, algorithm=algorithm, slices=1), 2)  # noqa: B023
    # one tenth of the documents: navigation against the stack
    tenth = baselines.with_parents(wide.where("doc % 10 = 0"))
    tenth.write.parquet(f"{folder}/tenth")
    tenth = spark.read.parquet(f"{folder}/tenth")
    emp, mail = of(tenth, "employee"), of(tenth, "email")
    for way in ("up", "down"):
        timed(f"exp1_qs1_nav_{way}", lambda: getattr(baselines, f"nav_{way}")(tenth, emp, mail, "child")[0], 2)  # noqa: B023
    timed("exp1_qs1_stack_desc", lambda: structural_join(emp, mail, axis="child", algorithm="stack_desc", slices=1), 2)
    # native joins over three access paths, cursors and the stack, at two selectivities of both lists
    for percent in (10, 25):
        chosen = [of(wide, tag).where(F.pmod(F.xxhash64("doc", "s"), F.lit(100)) < percent) for tag in ("employee", "email")]
        copies_of = {"no_index": chosen, "ranged": [baselines.ranged_layout(x) for x in chosen], "covering": [baselines.covering_layout(x, f"cover_{percent}_{k}") for k, x in enumerate(chosen)]}
        for path, lists in copies_of.items():
            timed(f"exp2_{percent}_theta_{path}", lambda: theta_pairs(*lists, "child", "merge"), 2)  # noqa: B023
        timed(f"exp2_{percent}_cursor", lambda: baselines.cursor_stack(*chosen, "child"), 2)  # noqa: B023
        timed(f"exp2_{percent}_stack_desc", lambda: structural_join(*chosen, axis="child", algorithm="stack_desc", slices=1), 2)  # noqa: B023
    # chains by sweeps
    for name, pattern in (("qc1", "manager/employee/email"), ("qc2", "manager//employee/email")):
        for strategy in ("A2", "D2"):
            timed(f"exp4_{name}_{strategy}_sweep", lambda: match(plain, pattern, strategy, "sweep"), 2)  # noqa: B023
    print(json.dumps({"metric": "structural_join_seconds", "value": round(sum(t for k, t in times.items() if not k.startswith("exp")), 3), "unit": "sec", "queries": times, "sf": os.path.basename(SF_DIR.rstrip("/"))}), flush=True)
    spark.stop()


if __name__ == "__main__":
    main()
