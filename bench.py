"""Headline queries: raw-filtered scans beside plain parses of the same files. Prints one JSON line.

``queries`` holds the seconds of raw-filtered runs with planning included; ``detail``
the baselines, speedups, optimizer times and the gap between chosen and best cascade.
"""

from __future__ import annotations

import json
import os
import statistics
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g")
             .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate())
    spark.sparkContext.setLogLevel("ERROR")
    from dataclasses import replace

    from rawsieve import workloads as w
    from rawsieve.functions.compile import guard
    from rawsieve.functions.rawfilters import Options
    from rawsieve.operators import baselines, parse
    from rawsieve.operators.engine import plan_scan, raw_scan
    from rawsieve.plans.cascade import describe
    from rawsieve.plans.predicates import keys_of
    from rawsieve.plans.sampling import read_lines
    from rawsieve.sources import buffers, encode

    def timed(make, times: int = 3) -> float:
        took = []
        for _ in range(times + 1):
            t = time.perf_counter()
            make().write.format("noop").mode("overwrite").save()
            took.append(time.perf_counter() - t)
        return statistics.median(took[1:])

    queries, detail = {}, {}
    json_names = ("w_mb1", "w_mb2", "w_mb3_rare", "w_mb4", "w_ps1", "w_ps2", "w_ps3", "w_ps4", "w_ps5", "w_ps6", "w_ps7", "w_ps8", "w_ps9", "w_kv")
    gains = {"spark_json": [], "full_parse": [], "indexed": []}
    for name in json_names:
        encoding, schema, pred = w.SELECT[name]
        path = encode.raw(spark, sf_dir, encoding)
        size = sum(n for _, n in buffers.file_sizes(spark, path))
        narrow = parse.minimal_schema(schema, keys_of(pred))
        raw = timed(lambda: raw_scan(spark, path, "json", pred, schema))  # files listed, sample drawn, cascade planned, query run
        choice = w.planned(spark, sf_dir, name)
        full = timed(lambda: baselines.full_parse(spark, path, schema, pred))
        own = timed(lambda: baselines.spark_json(spark, path, schema, pred))
        indexed = timed(lambda: baselines.indexed_parse(read_lines(spark, path), narrow).where(pred.column()), 1)
        queries[name] = round(raw, 4)
        for k, v in (("spark_json", own), ("full_parse", full), ("indexed", indexed)):
            gains[k].append(v / raw)
        detail[name] = {"cascade": choice.describe(), "est_pass": round(choice.est_pass, 5), "mb": round(size / 1e6, 1), "mb_per_s": round(size / 1e6 / raw, 1), "full_parse_s": round(full, 4), "spark_json_s": round(own, 4),
                        "indexed_narrow_s": round(indexed, 4), "speedup_full": round(full / raw, 2), "speedup_spark": round(own / raw, 2), "speedup_indexed": round(indexed / raw, 2),
                        "optimizer_ms": {k: round(1e3 * v, 2) for k, v in choice.times.items()}, "optimizer_share": round(choice.times["total_s"] / raw, 4),
                        "scored": choice.space.scored, "overlapping": round(choice.space.overlapping / max(1, choice.space.ordered), 3)}
    detail["json"] = {k: {"geometric_mean": round(statistics.geometric_mean(v), 2), "best": round(max(v), 2), "slower": sum(x < 1 for x in v)} for k, v in gains.items()}
    for name in ("w_lg1", "w_lg2", "w_lg3", "w_lg4"):
        encoding, _, pred = w.SELECT[name]
        path = encode.raw(spark, sf_dir, encoding)
        raw = timed(lambda: raw_scan(spark, path, "text", pred))
        plain = timed(lambda: read_lines(spark, path).where(pred.column()))
        queries[name] = round(raw, 4)
        detail[name] = {"cascade": w.planned(spark, sf_dir, name).describe(), "line_search_s": round(plain, 4), "speedup": round(plain / raw, 2)}
    for name in ("w_th3", "w_th12", "w_th19"):
        queries[name] = round(timed(lambda: w.WORKLOADS[name](spark, sf_dir), 2), 4)
        plain = timed(lambda: w.WORKLOADS[name](spark, sf_dir, Options(mode="global", cap=0)), 2)
        detail[name] = {"plain_parse_s": round(plain, 4), "speedup": round(plain / queries[name], 2)}
    queries["w_avro"] = round(timed(lambda: w.w_avro(spark, sf_dir), 2), 4)
    detail["w_avro"] = {"decode_all_s": (full := round(timed(lambda: w.b8_avro_full(spark, sf_dir), 2), 4)), "speedup": round(full / queries["w_avro"], 2)}
    queries["w_parq"] = round(timed(lambda: w.w_parq(spark, sf_dir), 2), 4)
    detail["w_parq"] = {"reader_s": (full := round(timed(lambda: w.b9_parquet_arrow(spark, sf_dir), 2), 4)), "speedup": round(full / queries["w_parq"], 2),
                        "spark_reader_s": round(timed(lambda: w.b9_parquet_spark(spark, sf_dir), 2), 4)}
    path = encode.raw(spark, sf_dir, "pcap")
    for name in ("w_pk1", "w_pk2", "w_pk3", "w_pk4"):
        queries[name] = round(timed(lambda: w.packets_of(spark, sf_dir, name), 2), 4)
        where = w.PACKETS[name][1]
        detail[name] = {"decode_all_s": (full := round(timed(lambda: baselines.packets(spark, path, "decode").where(where), 2), 4)), "speedup": round(full / queries[name], 2)}

    # every cascade of one query: chosen, best and worst
    encoding, schema, pred = w.SELECT["w_ps1"]
    path, choice = encode.raw(spark, sf_dir, encoding), w.planned(spark, sf_dir, "w_ps1")
    trees = [choice.cascade, *[t for t in w.trees_of(choice) if t != choice.cascade]]
    runs = [(describe(t), timed(lambda: raw_scan(spark, path, "json", pred, schema, choice=replace(choice, cascade=t)), 2)) for t in trees]
    best = min(s for _, s in runs)
    detail["all_cascades"] = {"cascades": len(runs), "runs": [(d, round(s, 4)) for d, s in runs], "chosen_to_best": round(runs[0][1] / best, 2), "worst_to_best": round(max(s for _, s in runs) / best, 2)}

    # shares of records that pass, from few to all
    sweep = {}
    for share in w.SHARES:
        path = encode.raw(spark, sf_dir, f"swept_{share}")
        pred = w.P.contains("text", "zqxjkvw")
        c, _ = plan_scan(spark, path, "json", pred, encode.FEED)
        raw, full = timed(lambda: raw_scan(spark, path, "json", pred, encode.FEED, choice=c), 2), timed(lambda: baselines.full_parse(spark, path, encode.FEED, pred), 2)
        sweep[share] = {"speedup": round(full / raw, 2), "cascade": c.describe()}
    detail["w_sel"] = sweep

    # tasks that share one scan
    encoding, schema, pred = w.SELECT["w_ps1"]
    path, files = encode.raw(spark, sf_dir, encoding), None
    c, files = plan_scan(spark, path, "json", pred, schema)
    detail["w_cores"] = {n: round(timed(lambda: buffers.searched_lines(spark, path, c.cascade, guard(c.cascade, "json"), files, n), 2), 4) for n in w.CORES}

    # key-value filters and recalibration, on and off
    encoding, schema, pred = w.SELECT["w_kv"]
    path = encode.raw(spark, sf_dir, encoding)
    on, off = (timed(lambda: raw_scan(spark, path, "json", pred, schema, Options(kv=kv)), 2) for kv in (True, False))
    detail["kv_ablation"] = {"on_s": round(on, 4), "off_s": round(off, 4), "gain": round(off / on, 2)}
    encoding, schema, pred = w.SELECT["w_mb1"]
    path = encode.raw(spark, sf_dir, encoding)
    s = parse.minimal_schema(schema, {"id", "text", "created_at"})
    modes = {}
    for label, o in (("on", Options(mode="partition", block_bytes=1 << 20, by="passing")), ("off", Options(mode="partition", block_bytes=1 << 20, resample=False))):
        modes[label] = round(timed(lambda: raw_scan(spark, path, "json", pred, s, o), 2), 4)
    detail["recalibration"] = modes | {"gain": round(modes["off"] / modes["on"], 2)}
    print(json.dumps({"metric": "raw_filtered_total", "value": round(sum(queries.values()), 3), "unit": "sec", "queries": queries, "sf": float(os.path.basename(sf_dir)[2:] or 0), "detail": detail}))


if __name__ == "__main__":
    main()
