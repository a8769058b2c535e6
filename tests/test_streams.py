"""Streams over files, run to the end of what is there."""

from pyspark.sql import functions as F

from verigraph.model import PropertyGraph
from verigraph.operators.chase import OnlineSession, truth_fixes
from verigraph.rules import pick
from verigraph.streaming import streams


def test_changed_nodes_are_cleaned(spark, tmp_path):
    g = PropertyGraph(
        spark.createDataFrame([("c:1", "customer"), ("o:1", "order")], "nid string, label string"),
        spark.createDataFrame([("o:1", "placed_by", "c:1")], "src string, elabel string, dst string"),
        spark.createDataFrame([("c:1", "name", "Ann"), ("o:1", "cust_name", "Bob")], "nid string, attr string, value string"),
    )
    truth = truth_fixes(spark.createDataFrame([("c:1", "name", "Ann")], "nid string, attr string, value string"))
    spark.sql("select 'o:1' as nid, timestamp '2024-01-01' as ts").write.parquet(f"{tmp_path}/in")
    changed = streams.file_stream(spark, f"{tmp_path}/in", streams.CHANGED)
    run = streams.clean_changed(changed, OnlineSession(g, pick("C03"), truth), f"{tmp_path}/out", f"{tmp_path}/state")
    assert run.awaitTermination(120)
    got = spark.read.parquet(f"{tmp_path}/out")
    assert [(r["kind"], {r["n1"], r["n2"]}) for r in got.collect()] == [("same_term", {"o:1", "c:1"})]


def test_validated_fields_are_kept_once(spark, tmp_path):
    rows = spark.createDataFrame([("c:1", "name", "Ann"), ("c:1", "name", "Ann"), ("c:1", "name", "Eve")], "nid string, attr string, value string")
    rows.withColumn("ts", F.lit("2024-01-01").cast("timestamp")).write.parquet(f"{tmp_path}/in")
    log = streams.truth_log(streams.file_stream(spark, f"{tmp_path}/in", streams.VALIDATED))
    run = log.writeStream.format("parquet").option("path", f"{tmp_path}/out").option("checkpointLocation", f"{tmp_path}/state").trigger(availableNow=True).start()
    assert run.awaitTermination(120)
    assert sorted(r["value"] for r in spark.read.parquet(f"{tmp_path}/out").collect()) == ["Ann", "Eve"]


def test_pending_violations(spark, tmp_path):
    """Opened once, fixed by the next close row, given up after a day: against a walk over the rows."""
    rows = [("a", "open", 0), ("a", "open", 1), ("a", "close", 5), ("b", "close", 2), ("b", "open", 3), ("c", "open", 1), ("c", "close", 40), ("a", "open", 30), ("d", "close", 90), ("d", "close", 91)]
    want, held = [], {}
    for nid, kind, hour in sorted(rows, key=lambda r: r[2]):
        for other, since in list(held.items()):
            if hour - since > 24:
                want.append((other, since, None, "given up"))
                del held[other]
        if kind == "open":
            held.setdefault(nid, hour)
        elif nid in held:
            want.append((nid, held.pop(nid), hour, "fixed"))
    base = "timestamp '2024-01-01' + make_interval(0, 0, 0, 0, {}, 0, 0)"
    for i, part in enumerate((rows[:6], rows[6:8], rows[8:9], rows[9:])):
        sql = " union all ".join(f"select '{n}' as nid, '{k}' as kind, {base.format(h)} as ts" for n, k, h in part)
        spark.sql(sql).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    got = streams.drain(streams.pending_violations(streams.file_stream(spark, f"{tmp_path}/in", "nid string, kind string, ts timestamp", 10)), f"{tmp_path}/out")
    zero = F.lit("2024-01-01").cast("timestamp").cast("long")
    hours = lambda c: ((F.col(c).cast("long") - zero) / 3600).cast("int")
    assert sorted(tuple(r) for r in got.select("nid", hours("opened"), hours("closed"), "outcome").collect()) == sorted(want, key=lambda r: r[:2])
