"""Headline figures: generation, search and baselines on the event lines, one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = os.pathsep.join([HERE, os.environ.get("PYTHONPATH", "")]).rstrip(os.pathsep)

from pyspark.sql import SparkSession  # noqa: E402


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("seqsig-bench").config("spark.driver.memory", "8g").config("spark.sql.shuffle.partitions", cpus)
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from seqsig.operators.baselines import gram_search, warp_scan
    from seqsig.operators.cluster import train_codebook
    from seqsig.operators.search import Index, search
    from seqsig.operators.segment import segment_dictionary, slide_segments
    from seqsig.operators.signature import encode_lines, piece_stats
    from seqsig.plans.index import index_size, insert_frozen, merged
    from seqsig.plans.metrics import accuracy_at
    from seqsig.plans.workloads import excerpt_queries, perturb
    from seqsig.sources.collections import collection

    d = int(os.environ.get("BENCH_D", "400"))
    took: dict[str, float] = {}
    facts: dict[str, object] = {"d": d}

    def run(name, make):
        began = time.perf_counter()
        out = make()
        took[name] = round(time.perf_counter() - began, 3)
        return out

    def kept(make):
        df = make().persist()
        df.count()
        return df

    lines = run("generate_lines", lambda: kept(lambda: collection(spark, sf_dir, "c1").repartition(int(cpus))))
    dictionary = run("generate_segments", lambda: kept(lambda: segment_dictionary(slide_segments(lines))))
    book = run("generate_codebook", lambda: train_codebook(dictionary, d, iters=2, sample_rows=50_000, weighted=True))
    postings = run("generate_signatures", lambda: kept(lambda: encode_lines(lines, book)))
    stats = kept(lambda: piece_stats(lines, 8))
    index = Index(book, postings, stats, 1, lines)
    queries = kept(lambda: excerpt_queries(lines, 100))

    def accuracy(answers, asked=queries):
        return {r["k"]: r["hits"] for r in accuracy_at(answers, asked).collect()}

    search(index, queries, 20).count()  # compiles
    found = run("search_signature_100", lambda: kept(lambda: search(index, queries, 20)))
    grams = run("search_grams_100", lambda: kept(lambda: gram_search(lines, queries, 3, 20)))
    scan = run("search_warp_scan_100", lambda: kept(lambda: warp_scan(lines, queries, 20)))
    facts["accuracy_signature"], facts["accuracy_grams"], facts["accuracy_warp"] = accuracy(found), accuracy(grams), accuracy(scan)
    noisy = kept(lambda: perturb(queries, 0.2))
    facts["accuracy_noise20"] = accuracy(run("search_noise20", lambda: kept(lambda: search(index, noisy, 20))), noisy)
    for steps in (2, 4):
        other = Index(book, kept(lambda s=steps: encode_lines(lines, book, s)), kept(lambda s=steps: piece_stats(lines, 8, s)), steps, lines)
        run(f"search_step{steps}", lambda: kept(lambda: search(other, queries, 20)))
    old, new = lines.where("piece_id % 5 <> 0"), lines.where("piece_id % 5 = 0")
    base = Index(book, encode_lines(old, book), piece_stats(old, 8), 1, old)
    facts["accuracy_insert25"] = accuracy(run("insert_and_search", lambda: kept(lambda: search(merged(base, insert_frozen(base, new)), queries, 20))))
    size = index_size(index).first()
    facts |= {"pieces": size["n_pieces"], "postings": size["n_postings"], "dense_bytes": size["dense_bytes"], "sparse_bytes": size["sparse_bytes"]}
    facts["warp_over_signature"] = round(took["search_warp_scan_100"] / took["search_signature_100"], 2)
    facts["seconds_per_query"] = round(took["search_signature_100"] / 100, 4)
    total = round(sum(took.values()), 3)
    print(json.dumps({"metric": "total_seconds", "value": total, "unit": "sec", "queries": took, "sf": os.path.basename(sf_dir.rstrip("/")), **facts}))
    spark.stop()


if __name__ == "__main__":
    main()
