"""The experiment workloads: (run_id, workload, corpus, family, params, metric, value) rows.

A workload is a driver loop over a parameter grid with one distributed job a point; only counters
come back. Shares, sizes and counts are deterministic, ``build_seconds`` and ``cost_validity`` are not.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sigsieve.functions.arrow_bytes import text_batches
from sigsieve.measures.accuracy import index_stats, scan_counters
from sigsieve.measures.cost_model import cache_proxies
from sigsieve.operators.grams import gram_profile
from sigsieve.plans.build import build_counted, build_index
from sigsieve.plans.params import SieveParams
from sigsieve.sources import corpora, families

SCHEMA = "run_id string, workload string, corpus string, family string, params map<string,string>, metric string, value double"
#: All given texts are scanned as strings.
AVS, IDS, IE = (SieveParams(beta=x, encoding="utf-8") for x in (6, 3, 4))


def _point(workload: str, corpus: str, family: str, params: dict, metrics: dict[str, float]) -> list[tuple]:
    run = f"{workload}/{corpus}/{family}/" + ",".join(f"{k}={v}" for k, v in params.items())
    own = {k: str(v) for k, v in params.items()}
    return [(run, workload, corpus, family, own, m, float(v)) for m, v in metrics.items()]


def rates(c: dict[str, float]) -> dict[str, float]:
    return {
        "items": c["items"], "bytes": c["bytes"], "candidates": c["candidates"], "filter_rate": 1 - c["candidates"] / max(c["items"], 1),
        "byte_filter_rate": 1 - c["candidate_bytes"] / max(c["bytes"], 1), "p_t": c["leaf_reaches"] / max(c["positions"], 1), "p_h": c["collisions"] / max(c["level1"] - c["stored"], 1),
    }


def scanned(items: DataFrame) -> DataFrame:
    """Items without their bytes, which a cache would hold beside the same text."""
    return items.select("item_id", "text", "n_bytes")


def measure(items: DataFrame, signatures: DataFrame, params: SieveParams, raw_col: str = "text", sample_col: str = "raw", **data) -> dict[str, float]:
    """Construction and one counted scan."""
    t = time.perf_counter()
    idx, n_forward, n_kept = build_counted(signatures, params, **data, raw_col=sample_col)
    seconds = time.perf_counter() - t
    c = scan_counters(items, idx, raw_col)
    own = rates(c) | index_stats(idx) | cache_proxies(c, idx.memory())
    return own | {"cover_forward": n_forward, "cover": n_kept, "build_seconds": seconds}


def frame(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, SCHEMA)


#: Corpus -> its signatures, the column that is scanned and how signatures are indexed for it.
def long_signatures(spark, sf_dir, corpus: str, n: int) -> tuple[DataFrame, str, str]:
    """Signatures with known matches in a corpus, filled up with ``n`` like them."""
    if corpus in ("packed", "random_bytes"):
        model = families.packed_windows(spark, sf_dir) if corpus == "packed" else families.digest_windows(spark, sf_dir)
        more = families.generate_binary(spark, model, n)
        return model.unionByName(more.withColumn("sig_id", -F.col("sig_id") - 1)), "raw", "latin-1"
    model = families.passage_literal(spark, sf_dir)
    more = families.generate(model.unionByName(families.passage_gap(spark, sf_dir)), n)
    return model.unionByName(more.withColumn("sig_id", -F.col("sig_id") - 1)), "text", "utf-8"


def avs_corpora(spark, sf_dir, n: int = 900) -> DataFrame:
    """Long signatures, with gaps among them and some that match, on four kinds of files."""
    rows = []
    for name in ("packed", "prose", "html", "random_bytes"):
        items = corpora.CORPORA[name](spark, sf_dir).persist()
        sigs, col, encoding = long_signatures(spark, sf_dir, name, n)
        sigs = sigs.persist()
        profile = gram_profile(items, col).persist()
        for order in ("freq", "freq/tf"):
            rows += _point("avs", name, "synthetic", {"n": n, "beta": 6, "order": order}, measure(items, sigs, AVS.but(encoding=encoding, order=order), col, profile=profile))
        for df in (items, sigs, profile):
            df.unpersist()
    return frame(spark, rows)


def avs_db_scale(spark, sf_dir, sizes=(300, 900, 1500, 3000)) -> DataFrame:
    """Growing signature databases on structured binary items (``bench.py`` goes on to 300,000)."""
    items = corpora.packed(spark, sf_dir).persist()
    profile = gram_profile(items, "raw").persist()
    rows = []
    for n in sizes:
        sigs, col, encoding = long_signatures(spark, sf_dir, "packed", n)
        sigs = sigs.persist()
        rows += _point("avs_scale", "packed", "synthetic", {"n": n, "beta": 6}, measure(items, sigs, AVS.but(encoding=encoding, order="freq/tf"), col, profile=profile))
        sigs.unpersist()
    return frame(spark, rows)


def ids_by_day(spark, sf_dir) -> DataFrame:
    """Short rules on five weekdays of packets, with the plain and the data-conscious cover."""
    sigs = families.packet_rules(spark, sf_dir).persist()
    profile = gram_profile(corpora.packets(spark, sf_dir), "raw").persist()
    rows = []
    for day in range(1, 6):
        d = f"2024-01-{day:02d}"
        items = corpora.packets_of(spark, sf_dir, d, d).persist()
        for order in ("freq", "freq/tf"):
            rows += _point("ids", "packets", "packet_rule", {"day": d, "beta": 3, "order": order}, measure(items, sigs, IDS.but(order=order), profile=profile))
    return frame(spark, rows)


def ie_entities(spark, sf_dir, customers: int = 30) -> DataFrame:
    """Entity variants (customers, nations, suppliers, parts, hosts, planted) on order notes, pages and
    prose, with plain and rarest q-grams. Every order names a customer and a nation, so notes can
    hardly be filtered; a few customers alone are a point of their own, ``entity_some``."""
    text_batches(spark)
    every = families.entities(spark, sf_dir).unionByName(families.trade_entities(spark, sf_dir)).unionByName(families.planted(spark))
    every = every.repartition(4 * spark.sparkContext.defaultParallelism).persist()  # a small file is one task, but rewriting takes its time
    some = families.entities(spark, sf_dir, customers).where("sig_id < 2000000000").persist()
    rows = []
    for name in ("notes", "html", "prose"):
        items = scanned(corpora.CORPORA[name](spark, sf_dir)).persist()
        for family, sigs in (("entity", every), *([("entity_some", some)] if name == "notes" else [])):
            for p, more in ((IE, {}), (IE.but(order="qgram_df", occurrence="rarest"), {"sample": items})):
                rows += _point("ie", name, family, {"beta": 4, "order": p.order, "signatures": sigs.count()}, measure(items, sigs, p, sample_col="text", **more))
        items.unpersist()
    return frame(spark, rows)


def sweep_bloom_bits(spark, sf_dir, sizes=(300, 1500), logs=(8, 10, 12, 14, 16, 18)) -> DataFrame:
    """Filter size against database size."""
    model = families.passage_literal(spark, sf_dir)
    items = corpora.prose(spark, sf_dir)
    rows = []
    for n in sizes:
        sigs = families.generate(model, n).persist()
        for m in logs:
            rows += _point("bloom_bits", "prose", "synthetic", {"n": n, "log2_bits": m}, measure(items, sigs, AVS.but(bloom_bits=1 << m)))
    return frame(spark, rows)


def sweep_shape(spark, sf_dir) -> DataFrame:
    """Trie height, hashed bytes, and number of hashes."""
    sigs = families.passage_literal(spark, sf_dir).persist()
    items = corpora.prose(spark, sf_dir)
    rows = []
    grid = [AVS.but(b=b) for b in (1, 2, 3)] + [AVS.but(beta=x) for x in (0, 1, 2, 3, 4, 8)]
    grid += [AVS.but(hashes=h) for h in (("xor_shift",), ("rs",), ("xor_shift", "rs", "fnv"), ("xor_shift", "rs", "fnv", "murmur_like"))]
    for p in grid:
        rows += _point("shape", "prose", "passage_literal", {"b": p.b, "beta": p.beta, "hashes": "+".join(p.hashes)}, measure(items, sigs, p))
    return frame(spark, rows)


def sweep_cover(spark, sf_dir) -> DataFrame:
    """What refinement saves, for every family."""
    rows = []
    for name in ("passage_literal", "passage_gap", "packet_rule", "entity"):
        sigs = families.FAMILIES[name](spark, sf_dir).persist()
        for p in (AVS if name.startswith("passage") else IDS,):
            for refine in (True, False):
                _, n_forward, n_kept = build_counted(sigs, p.but(refine=refine))
                rows += _point("cover", "-", name, {"refine": refine}, {"cover_forward": n_forward, "cover": n_kept, "gain": 1 - n_kept / max(n_forward, 1)})
    return frame(spark, rows)


def sweep_balance(spark, sf_dir, n: int = 1500) -> DataFrame:
    """Allocation policies, more candidates a signature, and splitting."""
    sigs = families.generate(families.passage_literal(spark, sf_dir), n).persist()
    items = corpora.prose(spark, sf_dir)
    rows = []
    for policy in ("balanced", "random", "first"):
        for gamma, load in ((1, None), (2, None), (3, None), (1, 100)):
            p = AVS.but(policy=policy, gamma=gamma, max_load=load)
            rows += _point("balance", "prose", "synthetic", {"policy": policy, "gamma": gamma, "max_load": load}, measure(items, sigs, p))
    return frame(spark, rows)


def sweep_data_conscious(spark, sf_dir) -> DataFrame:
    """Profile on one half of the documents, rates on the other half and on pages."""
    text_batches(spark)
    sigs = families.passage_literal(spark, sf_dir).persist()
    prose = scanned(corpora.prose(spark, sf_dir)).persist()
    half = F.col("item_id").cast("long") % 2
    known, other, drift = prose.where(half == 0), prose.where(half == 1), scanned(corpora.html(spark, sf_dir))
    profile = gram_profile(known, "text").persist()
    rows = []
    for beta in (4, 6):
        for order, more in (("freq", {}), ("freq/tf", {}), ("qgram_df", {"occurrence": "rarest"})):
            p = SieveParams(beta=beta, order=order, **more)
            for corpus, items in (("other half", other), ("pages", drift)):
                rows += _point("data_conscious", corpus, "passage_literal", {"beta": beta, "order": order}, measure(items, sigs, p, profile=profile, sample=known, sample_col="text"))
    return frame(spark, rows)


def cost_points(spark, sf_dir, sizes=(300, 1500), logs=(8, 10, 14)) -> DataFrame:
    """Counters that the cost model is fitted to, and its predicted cost by position with unit costs
    1, 4 and 1,000 for a node, a hash and a verified byte."""
    from sigsieve.measures.cost_model import CostModel

    model = CostModel(1, 4, 1000)
    d = sweep_bloom_bits(spark, sf_dir, sizes, logs).groupBy("run_id", "corpus", "family", "params").pivot("metric", ["p_t", "p_h", "filter_rate"]).agg(F.first("value"))
    rows = []
    for r in d.collect():
        rows += _point("cost_model", r.corpus, r.family, r.params, {"cost": model.per_position(r.p_t, r.p_h), "p_t": r.p_t, "p_h": r.p_h})
    return frame(spark, rows)


def ids_scale(spark, sf_dir, tops=(329, 389, 449, 539)) -> DataFrame:
    """The scale experiment for short rules: more and more values a rule exists for."""
    items = corpora.packets(spark, sf_dir).persist()
    profile = gram_profile(items, "raw").persist()
    rows = []
    for top in tops:
        sigs = families.packet_rules(spark, sf_dir, 300, top).persist()
        for order in ("freq", "freq/tf"):
            rows += _point("ids_scale", "packets", "packet_rule", {"n": sigs.count(), "order": order}, measure(items, sigs, IDS.but(order=order), profile=profile))
    return frame(spark, rows)


def memory_scale(spark, sf_dir, sizes=(300, 900, 1500, 3000)) -> DataFrame:
    """Index bytes against an automaton's and a pointer trie's over the same signatures."""
    from sigsieve.operators.baselines import Automaton, anchors, trie_memory

    model = families.passage_literal(spark, sf_dir).unionByName(families.passage_gap(spark, sf_dir))
    rows = []
    for n in sizes:
        sigs = families.generate(model, n).persist()
        m = build_index(sigs, AVS).memory()
        own = {"index_nodes": m["nodes"], "index": sum(v for k, v in m.items() if k != "dense_table"), "automaton": Automaton(anchors(sigs)[0]).memory, "trie_q8": trie_memory(sigs, 8)}
        rows += _point("memory", "-", "synthetic", {"n": n}, own)
    return frame(spark, rows)


def seconds_of(df: DataFrame, times: int = 2) -> float:
    """The shorter of some runs, written nowhere."""
    out = []
    for _ in range(times):
        t = time.perf_counter()
        df.write.format("noop").mode("overwrite").save()
        out.append(time.perf_counter() - t)
    return min(out)


def cost_validity(spark, sf_dir, sizes=(300, 900), logs=(8, 10, 12, 14), larger: int = 3000) -> DataFrame:
    """The cost model fitted to measured seconds of a filter-size sweep: its error on each point left out
    of the fit, and on a larger database that the fit hasn't seen. Times vary from run to run."""
    from sigsieve.measures.cost_model import fit
    from sigsieve.plans.match import match

    items, model = corpora.prose(spark, sf_dir).select("item_id", "text", "n_bytes").persist(), families.passage_literal(spark, sf_dir)
    points = []
    for n, m in [(n, m) for n in sizes for m in logs] + [(larger, 14)]:
        sigs = families.generate(model, n).persist()
        idx = build_index(sigs, AVS.but(bloom_bits=1 << m, encoding="utf-8"))
        points.append(((n, m), scan_counters(items, idx), seconds_of(match(items, sigs, idx=idx, engine="automaton"))))
        sigs.unpersist()
    rows = []
    for k, ((n, m), c, seconds) in enumerate(points):
        model_ = fit([(x, t) for j, ((size, _), x, t) in enumerate(points) if j != k and size != larger])
        rows += _point("cost_validity", "prose", "synthetic", {"n": n, "log2_bits": m, "held_back": n == larger}, {"relative_error": abs(model_.seconds(c) / seconds - 1), "seconds_model": model_.seconds(c), "seconds": seconds})
    return frame(spark, rows)


WORKLOADS = {f.__name__: f for f in (avs_corpora, avs_db_scale, ids_by_day, ids_scale, ie_entities, sweep_bloom_bits, sweep_shape, sweep_cover, sweep_balance, sweep_data_conscious, cost_points, cost_validity, memory_scale)}
