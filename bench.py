"""Times of the headline queries: one JSON line. BENCH_SF_DIR and BENCH_CPUS choose the data and the cores.

Every entry runs once unmeasured and then up to BENCH_REPEAT times (the mean counts), alternatives in turns, so that neither
compilation nor the order of runs favours one of them. After BENCH_SECONDS no further repeats are begun, and entries without
any are named under `skipped`; the line is printed, too, when the process is asked to end. Updates are stored before the clock starts, as is the updated database
that recomputation reads; incremental detection starts from the stored violations of the old data.
"""

import json
import os
import signal
import sys
import time
from pathlib import Path

ROOT = str(Path(__file__).resolve().parent)
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join([ROOT, os.environ.get("PYTHONPATH", "")])

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from quarrel.catalog import RULES, relations, rule_family  # noqa: E402
from quarrel.plans import blocks, compile, delta  # noqa: E402
from quarrel.queries import update_of  # noqa: E402
from quarrel.sources.tables import Database, stored  # noqa: E402

REPEAT = int(os.environ.get("BENCH_REPEAT", "5"))
SECONDS = float(os.environ.get("BENCH_SECONDS", "420"))
NAMES = ["conf_open_line", "conf_ship_date", "fd_line_part", "mis_cust_orders", "dup_part_twin", "conf_signup_first"]
#: Rules over relations that change.
UPDATED = NAMES[:-1]
CHANGED = ["orders", "lineitem", "part"]
SHARES = (1, 10, 50, 250, 450)
PROCESSORS = (1, 4, 8, 12, 16, 20)
FAMILIES = (20, 40, 60, 80, 100)


def count(*frames) -> int:
    return sum(f.agg(F.count(F.lit(1))).first()[0] for f in frames)


def main() -> None:
    sf, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").config("spark.cleaner.referenceTracking.cleanCheckpoints", "true").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    family = Database.read(spark, sf, ["lineitem", "orders", "customer", "part", "supplier", "nation"])
    db = Database.read(spark, sf, sorted({*relations(*NAMES), "customer"}))
    rules, updated = [RULES[n] for n in NAMES], [RULES[n] for n in UPDATED]
    detector = delta.Detector(updated, db)

    def in_blocks(n=8, **options):
        return lambda: count(*blocks.detect_blocks(rules, db, n, **options)[0].values())

    def increment(up):
        def run():
            plus, minus = detector.changes(up)
            return count(*plus.values(), *minus.values())

        return run

    def recompute(after):
        return lambda: count(*[compile.detection_query(r, after) for r in updated])

    groups = [{f"native_{n}": (lambda r=RULES[n]: count(compile.detect_native(r, db)))} for n in NAMES]
    sets = [{"serial_set": lambda: count(*[compile.detection_query(r, db) for r in rules]), "blocks_set": in_blocks(), "blocks_set_no_split": in_blocks(skew=False), "blocks_set_per_rule": in_blocks(shared_shuffle=False)}]
    families = [{f"rules_{k}": (lambda k=k: compile.violation_counts(rule_family(k), family).count())} for k in FAMILIES]
    for share in SHARES:
        up = update_of(db, CHANGED, share).stored()
        after = up.after
        after = after.replaced(**{rel: stored(after[rel]) for rel in CHANGED})
        tag = f"{share / 10:g}".replace(".", "_")
        groups.append({f"increment_{tag}": increment(up), f"recompute_{tag}": recompute(after)})
    groups += [*sets, *families, {f"blocks_n_{n}": in_blocks(n) for n in PROCESSORS}]
    seconds, repeats, begun = {}, {}, time.time()

    def line() -> str:
        pairs = {f"incremental_vs_batch_{s / 10:g}".replace(".", "_"): (f"recompute_{s / 10:g}".replace(".", "_"), f"increment_{s / 10:g}".replace(".", "_")) for s in SHARES}
        pairs |= {"split_vs_no_split": ("blocks_set_no_split", "blocks_set"), "shared_vs_per_rule": ("blocks_set_per_rule", "blocks_set")}
        ratios = {k: round(seconds[x] / seconds[y], 2) for k, (x, y) in pairs.items() if x in seconds and y in seconds}
        won = [s / 10 for s in SHARES if ratios.get(f"incremental_vs_batch_{s / 10:g}".replace(".", "_"), 0) > 1]
        skipped = [n for g in groups for n in g if n not in seconds]
        return json.dumps({"metric": "total of the headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": sf, "repeats": repeats, "ratios": ratios, "incremental_wins_up_to_percent": max(won, default=0), "skipped": skipped})

    def ended(*_):
        print(line(), flush=True)
        os._exit(0)

    signal.signal(signal.SIGTERM, ended)
    for group in groups:
        times = {name: [] for name in group}
        for k in range(REPEAT + 1):
            if time.time() - begun > SECONDS:
                break
            for name, run in group.items():
                t = time.time()
                run()
                if k:
                    times[name].append(time.time() - t)
        for name, own in times.items():
            print(name, [round(t, 2) for t in own], file=sys.stderr, flush=True)
            if own:
                seconds[name], repeats[name] = round(sum(own) / len(own), 3), len(own)
    print(line())


if __name__ == "__main__":
    main()
