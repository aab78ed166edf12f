"""Runs the experiment workloads at $BENCH_SF_DIR and prints their tables in Markdown: python study.py [section ...].

Sections: errors, recall, confounders, polarity, similarity, frequencies.
"""

from __future__ import annotations

import os
import sys
import tempfile

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from pointcount.plans import planner  # noqa: E402
from pointcount.plans import tasks as P  # noqa: E402
from pointcount.queries.tasks import RANK_KS, docs, half_of, labels  # noqa: E402
from pointcount.spec import METHODS  # noqa: E402

CPUS = int(os.environ.get("BENCH_CPUS", "8"))
SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.01")
#: Upper ends of the groups of exact counts that errors are averaged over.
GROUPS = [(1, "1"), (2, "2"), (4, "3-4"), (9, "5-9"), (29, "10-29"), (99, "30-99"), (1 << 60, "100+")]


def table(names: list[str], rows: list) -> None:
    print("| " + " | ".join(names) + " |\n|" + "---|" * len(names))
    for r in rows:
        print("| " + " | ".join(f"{x:.3f}" if isinstance(x, float) else str(x) for x in r) + " |")
    print(flush=True)


def errors(spark) -> None:
    group = F.expr("CASE " + " ".join(f"WHEN true_n <= {top} THEN {i}" for i, (top, _) in enumerate(GROUPS)) + " END")
    for scale in planner.SCALES:
        found = {}
        runs = [(m, m, {}) for m in METHODS] + [("row_signed_cu, bounded", "row_signed_cu", {"signed_rule": "bounded"})]
        for name, method, options in runs:
            rows = P.intrinsic(docs(spark, SF), [method], scale=scale, **options).groupBy(group.alias("g")).agg(*[(F.sum(F.col(c) * F.col("n_items")) / F.sum("n_items")).alias(c) for c in ("mre", "oe", "ue")], F.sum("n_items").alias("n"))
            found[name] = {r["g"]: r for r in rows.collect()}
        sizes = next(iter(found.values()))
        for part, title in (("mre", "mean relative error"), ("oe", "over-estimation"), ("ue", "under-estimation")):
            print(f"\nCounters by {scale}, {title} by exact count (items: {', '.join(str(sizes[g]['n']) for g in sorted(sizes))})\n")
            table(["method", *(GROUPS[g][1] for g in sorted(sizes))], [(name, *(float(r[g][part]) for g in sorted(sizes))) for name, r in found.items()])


def recall(spark) -> None:
    for score in ("pmi", "llr"):
        rows = []
        for method in ("row_min", "row_min_cu", "row_signed_cu", "row_denoised_cu", "decay_linear_cu", "decay_sqrt_cu"):
            got = {r["k"]: r["recall"] for r in P.ranking_recall(docs(spark, SF), method, score, RANK_KS).collect()}
            rows.append((method, *(got[k] for k in RANK_KS)))
        print(f"\nRecall of the top K by {score}\n")
        table(["method", *map(str, RANK_KS)], rows)


def confounders(spark) -> None:
    rows = []
    for ratio in P.PSEUDO_RATIOS:
        got = {(r["strategy"], r["method"]): r for r in P.pseudoword_table(docs(spark, SF), ratio).collect()}
        rows.append((ratio, *(f"{got[x, m]['accuracy']:.1f}{'' if got[x, m]['p'] < 0.05 else '*'}" for x in P.STRATEGIES for m in P.TASK_METHODS)))
    rows.append(("exact", *(f"{got[x, 'exact']['accuracy']:.1f}" if i == 0 else "" for x in P.STRATEGIES for i in range(3))))
    print(f"\nConfounder choice, % right by counters for each type ({got[P.STRATEGIES[0], 'exact']['n']} instances; * p >= 0.05 against exact)\n")
    table(["counters", *(f"{x}, {m}" for x in P.STRATEGIES for m in P.TASK_METHODS)], rows)


def polarity(spark) -> None:
    rows = []
    for part, ratio in P.POLARITY_RATIOS.items():
        got = {r["method"]: r for r in P.polarity_table(half_of(spark, SF, part), labels(spark, SF), ratio).collect()}
        rows.append((part, got["exact"]["n"], *(f"{got[m]['accuracy']:.1f}{'' if got[m]['p'] < 0.05 else '*'}" for m in ("exact", *P.TASK_METHODS))))
    print("\nWord polarity, % right (* p >= 0.05 against exact)\n")
    table(["corpus", "words", "exact", *P.TASK_METHODS], rows)


def similarity(spark) -> None:
    rows = []
    for ratio in P.SIMILARITY_RATIOS:
        cos = P.written(P.similarity_cosines(docs(spark, SF), ["exact", *P.TASK_METHODS], ["pmi", "llr"], ratio), "cosines")
        by = ["score", "method", "set_name"]
        rho = {tuple(r[c] for c in by): r["rho"] for r in P.M.spearman(cos, "cosine", "gold", by).collect()}
        p = {tuple(r[c] for c in by): r["p"] for r in P.rank_bootstrap(cos).collect()}
        for score in ("pmi", "llr"):
            cell = lambda m, s: f"{rho[score, m, s]:.2f}{'' if p.get((score, m, s), 1) < 0.05 else '*'}" if rho[score, m, s] is not None else "-"  # noqa: E731, B023
            rows.append((score, ratio, *(cell(m, s) for s in ("large", "small") for m in ("exact", *P.TASK_METHODS))))
    print("\nSimilarity, rank correlation with the gold (* p >= 0.05 against exact)\n")
    table(["score", "counters", *(f"{s}, {m}" for s in ("large", "small") for m in ("exact", *P.TASK_METHODS))], rows)


def frequencies(spark) -> None:
    rows = P.pair_frequencies(docs(spark, SF), labels(spark, SF)).where("n1 in (1, 2, 3, 5, 10, 20, 50, 100)").orderBy("task", "n1").collect()
    print("\nCumulative share of test pairs by true count plus one\n")
    table(["task", "count + 1", "share"], [(r["task"], r["n1"], float(r["share"])) for r in rows])


def main() -> None:
    conf = {"spark.sql.shuffle.partitions": str(CPUS), "spark.driver.memory": "12g", "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false", "spark.sql.session.timeZone": "UTC", "spark.checkpoint.dir": "file://" + tempfile.mkdtemp(prefix="study-")}
    spark = SparkSession.builder.master(f"local[{CPUS}]").config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    for section in sys.argv[1:] or ["errors", "recall", "confounders", "polarity", "similarity", "frequencies"]:
        {"errors": errors, "recall": recall, "confounders": confounders, "polarity": polarity, "similarity": similarity, "frequencies": frequencies}[section](spark)


if __name__ == "__main__":
    main()
