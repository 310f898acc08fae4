"""Times headline queries on $BENCH_SF_DIR with local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = SparkSession.builder.master(f"local[{os.environ.get('BENCH_CPUS', '4')}]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from overlapkit.operators import baselines as B
    from overlapkit.operators import sketches as K
    from overlapkit.operators.lsh import lsh_pairs
    from overlapkit.operators.related import related_all
    from overlapkit.operators.slice_index import SliceIndex
    from overlapkit.sources import domains as D

    times: dict[str, float] = {}

    def timed(name, f):
        start = time.time()
        out = f()
        if out is not None:
            out.write.format("noop").mode("overwrite").save()
        times[name] = round(time.time() - start, 3)
        print(name, times[name], file=sys.stderr, flush=True)

    d = D.columns(spark, sf)
    timed("warm_up", lambda: D.extract_domains({"nation": spark.read.parquet(f"{sf}/nation.parquet")}))
    timed("read_columns", lambda: d)
    for k in (64, 128):
        timed(f"sketch_one_hash_k{k}", lambda k=k: K.one_permutation(d, k))
        timed(f"sketch_minhash_k{k}", lambda k=k: K.minhash(d, k))
    timed("cardinality_hll", lambda: K.cardinality(d, "hll"))
    s = K.sketch_all(d, 64, "ooph", card="hll").persist()
    timed("sketch_all_one_hash", lambda: s)
    timed("plain_lsh_one_hash", lambda: lsh_pairs(s, 0.7, 64))
    timed("related_columns", lambda: related_all(s, SliceIndex.create(64, 0.05).insert(s)))
    timed("stack_columns", lambda: B.StackIndex.create(64, 0.05).insert(s).query(s, unordered=True))
    g = D.doc_grams(spark, sf)
    docs = K.sketch_all(g, 64, "ooph", card="hll").persist()
    timed("sketch_docs", lambda: docs)
    timed("related_docs", lambda: related_all(docs, SliceIndex.create(64, 0.05).insert(docs), js_threshold=0.7))
    timed("slice_index_docs", lambda: SliceIndex.create(64, 0.05).insert(docs).rows)
    timed("stack_index_docs", lambda: B.StackIndex.create(64, 0.05).insert(docs).rows)
    timed("size_partitioned_columns", lambda: B.SizePartLSH.create(s, 64, 8).query(s, 0.7))
    timed("exact_benchmark_docs", lambda: B.exact_pairs(D.bench_grams(spark, sf), g).agg(F.count("*")))
    del times["warm_up"]
    print(json.dumps({"metric": "total_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": Path(sf).name}))


if __name__ == "__main__":
    main()
