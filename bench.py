"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    os.environ.setdefault("PYSPARK_PYTHON", sys.executable)
    from itemset_engine import baselines, workloads
    from itemset_engine.operators import growth, measures
    from itemset_engine.operators.dictionary import SupportThreshold
    from itemset_engine.session import local_session, ship_code, stored
    from itemset_engine.sources import encodings
    from itemset_engine.sources.quest import quest

    spark = local_session(cpus, int(cpus))
    spark.sparkContext.setLogLevel("ERROR")
    ship_code(spark)
    times: dict[str, float] = {}
    figures: dict[str, float] = {}

    def run(name: str, make) -> None:
        t0 = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        times[name] = round(time.perf_counter() - t0, 3)

    run("warm_up", lambda: workloads.queries()["compact_growth_basket_type"](spark, sf_dir))
    names = workloads.queries()
    for name in ("profile_doc_words", "prefix_tree_cust_brand", "packed_triples_cust_brand", "compact_growth_basket_brand", "compact_growth_cust_brand", "compact_growth_basket_part", "compact_growth_orders_attr", "compact_growth_doc_words", "projected_growth_cust_brand", "hybrid_growth_cust_brand", "mllib_growth_cust_brand_60", "compact_growth_cust_brand_60", "apriori_cust_brand_60", "rules_basket_brand"):
        run(name, lambda n=name: names[n](spark, sf_dir))
    # build, conversion and mining against the pointer tree and others, by number of nodes
    tx = stored(encodings.cust_brand(spark, sf_dir), "bench-tx")
    base = stored(quest(spark, 20_000, items=2_000, mean_length=20, patterns=300, mean_pattern=6), "bench-quest")
    for label, data, xi in (("cust_brand", tx, "0.5"), ("quest", base, "0.02"), ("quest", base, "0.01")):
        for kernel in ("compact", "pointer", "vertical", "array", "ordered_nocond"):
            rows = {r.metric: r.value for r in measures.mining_profile(data, SupportThreshold(xi, relative=True), kernel, shards=None).collect()}
            figures |= {f"{label}_{xi}_{kernel}_{k}": round(rows[k], 3) for k in ("seconds", "initial_bytes", "model_peak_bytes", "nodes", "itemsets")}
    sizes = measures.structure_sizes(growth.prepared(tx, SupportThreshold("0.5", relative=True))[1])
    figures |= {f"cust_brand_0.5_{r.structure}_{r.metric}": round(r.value, 3) for r in sizes.where("metric in ('bytes_per_node', 'reduction', 'build_seconds', 'convert_seconds', 'nodes')").collect()}
    times.pop("warm_up")
    print(json.dumps({"metric": "total_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "figures": figures, "sf": sf_dir.rsplit("sf", 1)[-1], "miners": len(baselines.MINERS)}))


if __name__ == "__main__":
    main()
