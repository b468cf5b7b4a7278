"""Queries over the given tables: every method, variant, baseline and measure, and the relational
operators that its users need. SQL equivalents are in :mod:`sigsieve.workloads.oracles`."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sigsieve.functions.bloom import false_positive
from sigsieve.measures import accuracy
from sigsieve.operators import allocate, baselines, cover, grams, sieve
from sigsieve.operators.verify import occurrences, verify
from sigsieve.plans.build import build_index, construct
from sigsieve.plans.match import match
from sigsieve.plans.params import SieveParams
from sigsieve.sources import corpora, families
from sigsieve.sources.corpora import read
from sigsieve.streaming.scan import session_rate, windowed_rate
from sigsieve.workloads import runs

AVS, IDS, IE = runs.AVS, runs.IDS, runs.IE
#: The setting that SQL can express too: the best-ranked gram of the forward cover.
PLAIN = AVS.but(policy="first", refine=False, max_load=None)
QUERIES = {}


def query(f):
    QUERIES[f.__name__] = f
    return f


def _ids(df: DataFrame, name: str = "doc_id") -> DataFrame:
    return df.withColumn("item_id", F.col("item_id").cast("long")).withColumnRenamed("item_id", name)


# ---- the match and its variants


@query
def match_benchmark_docs(spark, d):
    """Benchmark passages in documents, through the sieve."""
    return _ids(match(corpora.prose(spark, d), families.passage_literal(spark, d), AVS, engine="literal"))


@query
def match_benchmark_docs_hints(spark, d):
    """The same by an equi-join of hits and index entries."""
    return _ids(match(corpora.prose(spark, d), families.passage_literal(spark, d), AVS, leaf_hints=True))


@query
def match_benchmark_docs_data_conscious(spark, d):
    """The same with the cover that the data's byte pairs suggest."""
    items = corpora.prose(spark, d)
    return _ids(match(items, families.passage_literal(spark, d), AVS.but(order="freq/tf"), engine="literal", profile=grams.gram_profile(items, "raw")))


@query
def match_regex_docs(spark, d):
    return _ids(match(corpora.prose(spark, d), families.planted(spark), IE))


@query
def match_regex_pages(spark, d):
    return _ids(match(corpora.html(spark, d), families.planted(spark), IE), "page_id")


@query
def match_gap_docs(spark, d):
    """Two windows of a passage with a bounded gap."""
    return _ids(match(corpora.prose(spark, d), families.passage_gap(spark, d), AVS, leaf_hints=True))


@query
def match_edge_conversations(spark, d):
    """Signatures at the limits of the method, some of which no gram stands for."""
    return match(corpora.dialogue(spark, d), families.edge(spark), SieveParams(beta=2))


@query
def match_events_ids(spark, d):
    """Short packet rules on all events."""
    items = corpora.packets(spark, d)
    p = IDS.but(order="freq/tf")
    return _ids(match(items, families.packet_rules(spark, d), p, engine="literal", profile=grams.gram_profile(items, "raw")), "event_id")


@query
def match_sessions_ids(spark, d):
    """The same rules on packets joined by user session."""
    return match(corpora.sessions(spark, d), families.packet_rules(spark, d), IDS, engine="literal")


@query
def match_entity_notes(spark, d):
    """Customer and nation variants in order notes: hits meet their few signatures in an equi-join."""
    items = corpora.notes(spark, d)
    p = IE.but(order="qgram_df", occurrence="rarest")
    return _ids(match(items, families.entities(spark, d), p, leaf_hints=True, sample=items), "o_orderkey")


@query
def match_segmented_docs(spark, d):
    """Candidates found in overlapping pieces of 4 KB, verified as whole documents."""
    items, sigs = corpora.prose(spark, d), families.passage_literal(spark, d)
    idx = build_index(sigs, AVS)
    hit = sieve.sieve_segments(items, idx, 4096, raw_col="raw")
    return _ids(verify(items.join(hit, "item_id", "left_semi"), sigs, "literal"))


@query
def match_binary_items(spark, d):
    """Byte signatures, with and without gaps, on packed records: the raw bytes are scanned."""
    return _ids(match(corpora.packed(spark, d), families.packed_windows(spark, d), AVS.but(encoding="latin-1"), raw_col="raw", leaf_hints=True), "l_orderkey")


@query
def match_binary_automaton(spark, d):
    """The same by the automaton behind the sieve."""
    return _ids(match(corpora.packed(spark, d), families.packed_windows(spark, d), AVS.but(encoding="latin-1"), "automaton", raw_col="raw"), "l_orderkey")


@query
def match_residual_stream_twin(spark, d):
    """The adaptive sieve, after a swap, on signatures some of which no gram stands for."""
    from sigsieve.streaming.adaptive import AdaptiveSieve

    items = corpora.dialogue(spark, d)
    live = AdaptiveSieve(families.edge(spark), SieveParams(beta=2), gain=-1.0)
    live.observe(items)
    live.refresh()
    return live.matches(items)


@query
def match_positions(spark, d):
    """All occurrences of the planted signatures, in characters."""
    return _ids(occurrences(corpora.prose(spark, d), families.planted(spark)))


@query
def false_negatives(spark, d):
    items, sigs = corpora.prose(spark, d), families.passage_literal(spark, d)
    idx = build_index(sigs, AVS)
    return accuracy.false_negatives(items, verify(items, sigs, "literal"), idx).agg(F.count(F.lit(1)).alias("lost"))


# ---- index construction


def _benchmark_rs(spark, d, params=AVS):
    runs_ = grams.signature_runs(families.passage_literal(spark, d), params)
    return grams.representative_grams(runs_, params)


def _rank(spark, d):
    return grams.gram_rank(grams.gram_frequency(_benchmark_rs(spark, d)))


@query
def rs_extract(spark, d):
    return _benchmark_rs(spark, d).select("sig_id", "gram", "off", F.hex("tail").alias("tail"))


@query
def rs_frequency(spark, d):
    return grams.gram_frequency(_benchmark_rs(spark, d))


@query
def gram_rank(spark, d):
    return _rank(spark, d).select("gram", "freq", "rank")


@query
def cover_forward(spark, d):
    return cover.cover_forward(_benchmark_rs(spark, d), _rank(spark, d))


@query
def cover_forward_gamma2(spark, d):
    return cover.cover_forward(_benchmark_rs(spark, d), _rank(spark, d), 2)


@query
def cover_data_conscious(spark, d):
    """The forward cover by frequency over the byte pairs of conversations."""
    profile = grams.gram_profile(corpora.dialogue(spark, d), "raw")
    return cover.cover_forward(_benchmark_rs(spark, d), grams.gram_rank(grams.gram_frequency(_benchmark_rs(spark, d)), profile)).select("gram", "freq", "rank")


@query
def cover_refined(spark, d):
    """Signatures that the refined cover leaves out, and grams that it wouldn't need: none."""
    c = construct(families.passage_literal(spark, d), AVS)
    inside = cover.cover_pairs(c.rs, c.forward).where(F.col("gram").isin(c.kept))
    own = inside.withColumn("n", F.count(F.lit(1)).over(Window.partitionBy("sig_id", "alt_no")))
    covered = inside.agg(F.countDistinct("sig_id").alias("covered"))
    needed = own.where("n = 1").select("gram").distinct().agg(F.count(F.lit(1)).alias("needed"))
    return covered.crossJoin(F.broadcast(needed)).select("covered", (F.lit(len(c.kept)) - F.col("needed")).cast("long").alias("redundant"))


@query
def cover_residual_greedy(spark, d):
    """The cover of the greedy that ranks anew after each pick."""
    pairs = [((r.sig_id, r.alt_no), r.gram) for r in _benchmark_rs(spark, d).select("sig_id", "alt_no", "gram").collect()]
    return spark.createDataFrame([(k, g) for k, g in enumerate(cover.residual_greedy(pairs))], "pick long, gram long")


@query
def allocation_balanced(spark, d):
    c = construct(families.passage_literal(spark, d), AVS)
    return spark.createDataFrame([(s, a, g, t.hex().upper()) for s, a, g, t in c.allocation], "sig_id long, alt_no long, gram long, tail string")


@query
def allocation_valid(spark, d):
    """Signatures without one leaf among their candidates: none."""
    got = allocation_balanced(spark, d)
    rs = _benchmark_rs(spark, d).select("sig_id", "gram", F.hex("tail").alias("tail"))
    bad = got.join(rs, ["sig_id", "gram", "tail"], "left_anti").agg(F.count(F.lit(1)).alias("invalid"))
    one = got.groupBy("sig_id").agg(F.count(F.lit(1)).alias("n")).agg(F.count(F.lit(1)).alias("allocated"), F.count_if(F.col("n") != 1).alias("repeated"))
    return one.crossJoin(F.broadcast(bad))


@query
def allocation_random(spark, d):
    rs, rank = _benchmark_rs(spark, d), _rank(spark, d)
    return allocate.random_allocation(cover.cover_pairs(rs, cover.cover_forward(rs, rank))).select("sig_id", "gram")


@query
def allocation_random_valid(spark, d):
    """Signatures, and random leaves that aren't among a signature's candidates: none."""
    got, rs = allocation_random(spark, d), _benchmark_rs(spark, d).select("sig_id", "gram")
    bad = got.join(rs, ["sig_id", "gram"], "left_anti").agg(F.count(F.lit(1)).alias("invalid"))
    return got.agg(F.countDistinct("sig_id").alias("allocated"), (F.count(F.lit(1)) - F.countDistinct("sig_id")).alias("repeated")).crossJoin(F.broadcast(bad))


@query
def cover_residual_valid(spark, d):
    """Signatures that the re-ranked greedy's cover covers: all."""
    return _benchmark_rs(spark, d).join(F.broadcast(cover_residual_greedy(spark, d).select("gram")), "gram", "left_semi").agg(F.countDistinct("sig_id").alias("covered"))


@query
def allocation_first(spark, d):
    rs, rank = _benchmark_rs(spark, d), _rank(spark, d)
    return allocate.first_allocation(cover.cover_pairs(rs, cover.cover_forward(rs, rank))).select("sig_id", "gram")


@query
def index_layout(spark, d):
    """Leaves, loads and bytes of the compiled index for each family."""
    rows = []
    for name in ("passage_literal", "passage_gap", "packet_rule", "entity"):
        idx = build_index(families.FAMILIES[name](spark, d), AVS if name.startswith("passage") else IDS)
        rows += [(name, k, float(v)) for k, v in accuracy.index_stats(idx).items()]
    return spark.createDataFrame(rows, "family string, metric string, value double")


@query
def generated_signatures(spark, d):
    return families.generate(families.passage_literal(spark, d), 1000).select("sig_id", "dialect", "pattern")


@query
def rewritten_signatures(spark, d):
    """Alternatives and runs of the hand-written and limit signatures."""
    s = families.planted(spark).unionByName(families.edge(spark).withColumn("sig_id", F.col("sig_id") + 100))
    return grams.signature_runs(s, IE).select("sig_id", "alt_no", "run_no", "off", F.hex("bytes").alias("bytes"))


# ---- the sieve


def _plain_index(spark, d):
    return build_index(families.passage_literal(spark, d), PLAIN)


def _exact(items, idx):
    """Candidates without collisions: an indexed gram with its tail occurs."""
    return sieve.probe(items, idx, "item_id", "text").where("is_indexed").select("item_id").distinct()


@query
def sieve_exact_candidates(spark, d):
    return _ids(_exact(corpora.prose(spark, d), _plain_index(spark, d)))


@query
def sieve_sql_candidates(spark, d):
    """The plan of built-in operators, on passages and dialogue."""
    items = corpora.dialogue(spark, d).unionByName(corpora._items(read(spark, d, "benchmark"), "benchmark", F.concat(F.lit("b"), F.col("item_id")), F.col("text")))
    idx = _plain_index(spark, d)
    entries = spark.createDataFrame([(g, t) for g, t in sorted({(g, t) for _, _, g, t in idx.entries})], "gram long, tail binary")
    return sieve.sieve_sql(items, entries)


@query
def sieve_bloom_candidates(spark, d):
    """Exact candidates and true matches that the Bloom sieve misses: none."""
    items, idx = corpora.prose(spark, d), _plain_index(spark, d)
    got = sieve.sieve(items, idx, "text").select("item_id")
    a = _exact(items, idx).join(got, "item_id", "left_anti").agg(F.count(F.lit(1)).alias("missed_exact"))
    b = verify(items, families.passage_literal(spark, d), "literal").join(got, "item_id", "left_anti").agg(F.count(F.lit(1)).alias("missed_matches"))
    return a.crossJoin(F.broadcast(b))


def _flagged(spark, d):
    """Documents flagged by exact candidates, with language, source and day-like keys."""
    docs = read(spark, d, "documents").select(F.col("doc_id"), "lang", "source", "n_chars", F.octet_length("text").cast("long").alias("n_bytes"))
    hit = _ids(_exact(corpora.prose(spark, d), _plain_index(spark, d))).withColumnRenamed("doc_id", "hit")
    return docs.join(hit, docs.doc_id == hit.hit, "left").withColumn("is_candidate", F.col("hit").isNotNull()).drop("hit")


@query
def filter_rate(spark, d):
    return accuracy.filter_rate(_flagged(spark, d))


@query
def filter_rate_by_lang(spark, d):
    return accuracy.filter_rate(_flagged(spark, d), "lang")


def _rate_cols():
    return [F.count(F.lit(1)).alias("items"), F.count_if("is_candidate").alias("candidates"), F.grouping_id().alias("level")]


@query
def rate_rollup(spark, d):
    return _flagged(spark, d).rollup("lang", "source").agg(*_rate_cols())


@query
def rate_cube(spark, d):
    return _flagged(spark, d).cube("lang", "source").agg(*_rate_cols())


@query
def rate_grouping_sets(spark, d):
    return _flagged(spark, d).groupingSets([["lang"], ["source"], []], "lang", "source").agg(*_rate_cols())


@query
def label_slice(spark, d):
    """Filter rate by labelled quality and toxicity."""
    return accuracy.filter_rate(_flagged(spark, d).join(read(spark, d, "labels"), "doc_id"), "quality", "toxic")


@query
def type_ab_breakdown(spark, d):
    """True positives and type A errors among exact candidates."""
    items, idx = corpora.prose(spark, d), _plain_index(spark, d)
    m = verify(items, families.passage_literal(spark, d), "literal")
    return accuracy.error_classes(items, m, idx).where("class <> 'type_b'").groupBy("class").agg(F.count(F.lit(1)).alias("n"))


@query
def error_classes(spark, d):
    """All classes for the default index, collisions included."""
    items = corpora.prose(spark, d)
    sigs = families.passage_literal(spark, d)
    return accuracy.error_classes(items, verify(items, sigs, "literal"), build_index(sigs, AVS.but(bloom_bits=256))).groupBy("class").agg(F.count(F.lit(1)).alias("n"))


@query
def scan_counters(spark, d):
    c = accuracy.scan_counters(corpora.prose(spark, d), build_index(families.passage_literal(spark, d), AVS))
    return spark.createDataFrame(sorted(c.items()), "counter string, value double")


@query
def gram_profile(spark, d):
    return grams.gram_profile(corpora.dialogue(spark, d), "raw")


@query
def gram_profile_documents(spark, d):
    """Totals of the profile of all documents: distinct pairs, positions, and (pair, document) pairs."""
    return grams.gram_profile(corpora.prose(spark, d), "raw").agg(F.count(F.lit(1)).alias("grams"), F.sum("tf").alias("positions"), F.sum("df").alias("pairs"))


@query
def bloom_theory(spark, d):
    rows = [(m, n, k) for m in (1 << 8, 1 << 12, 1 << 14, 1 << 18) for n in (10, 100, 863, 5000) for k in (1, 2, 3, 4)]
    df = spark.createDataFrame(rows, "bits long, stored long, hashes long")
    rate = F.pow(1 - F.pow(1 - 1 / F.col("bits"), F.col("hashes") * F.col("stored")), F.col("hashes"))
    return df.withColumn("rate", F.round(rate, 9))


@query
def bloom_theory_function(spark, d):
    """The same grid from the driver's function."""
    rows = [(m, n, k, round(false_positive(m, n, k), 9)) for m in (1 << 8, 1 << 12, 1 << 14, 1 << 18) for n in (10, 100, 863, 5000) for k in (1, 2, 3, 4)]
    return spark.createDataFrame(rows, "bits long, stored long, hashes long, rate double")


# ---- baselines: the matchers give the match itself


def _baseline(spark, d, run):
    return _ids(run(corpora.prose(spark, d), families.passage_literal(spark, d)))


@query
def baseline_brute(spark, d):
    return _baseline(spark, d, baselines.brute)


@query
def baseline_contains(spark, d):
    return _baseline(spark, d, lambda i, s: verify(i, s, "literal"))


@query
def baseline_automaton(spark, d):
    return _baseline(spark, d, lambda i, s: baselines.string_match(i, s, "automaton"))


@query
def baseline_skip_search(spark, d):
    return _baseline(spark, d, lambda i, s: baselines.string_match(i, s, "skip"))


@query
def baseline_python_regex(spark, d):
    return _ids(verify(corpora.prose(spark, d), families.planted(spark), "python"))


@query
def baseline_alternation(spark, d):
    return _ids(verify(corpora.prose(spark, d), families.planted(spark), "alternation"))


@query
def baseline_grouped_dfa(spark, d):
    """Packet rules, each tried on packets of its event type."""
    sigs = families.packet_rules(spark, d)
    group = {r.sig_id: r.pattern.split("|")[0] for r in sigs.select("sig_id", "pattern").collect()}
    items = corpora.packets(spark, d).withColumn("kind", F.substring_index("text", "|", 1))
    return _ids(baselines.grouped_dfa(items, sigs, group, "kind"), "event_id")


@query
def baseline_trie(spark, d):
    """Documents that an exact trie over 8-grams lets through."""
    return _ids(baselines.trie_filter(corpora.prose(spark, d), families.passage_literal(spark, d), 8).where("is_candidate").select("item_id"))


@query
def baseline_trie_by_q(spark, d):
    """Short against long q: candidates and pointer-trie bytes."""
    items, sigs, rows = corpora.prose(spark, d).persist(), families.passage_literal(spark, d), []
    for q in (2, 3, 4, 6, 8):
        rows.append((q, baselines.trie_filter(items, sigs, q).where("is_candidate").count(), baselines.trie_memory(sigs, q)))
    return spark.createDataFrame(rows, "q long, candidates long, bytes long")


@query
def baseline_bloom(spark, d):
    """True matches that one Bloom filter over 8-grams misses (none), and what it lets through."""
    items, sigs = corpora.prose(spark, d), families.passage_literal(spark, d)
    got = baselines.bloom_filter(items, sigs, 8).where("is_candidate").select("item_id")
    return verify(items, sigs, "literal").join(got, "item_id", "left_anti").agg(F.count(F.lit(1)).alias("missed"))


# ---- relational operators around the methods


@query
def item_sizes(spark, d):
    x = [corpora.CORPORA[c](spark, d).select("corpus", "n_bytes") for c in ("prose", "html", "dialogue", "packets")]
    u = x[0].unionByName(x[1]).unionByName(x[2]).unionByName(x[3])
    return u.groupBy("corpus").agg(F.count(F.lit(1)).alias("items"), F.sum("n_bytes").alias("bytes"), F.max("n_bytes").alias("largest"), F.percentile("n_bytes", F.lit(0.5)).alias("median"))


@query
def redact_tokens(spark, d):
    return read(spark, d, "documents").where(F.col("text").rlike("token = \"[0-9a-f]{40}\"")).select("doc_id", F.md5(F.regexp_replace("text", "token = \"[0-9a-f]{40}\"", "token = \"*\"")).alias("redacted"))


@query
def docs_rlike(spark, d):
    return read(spark, d, "documents").where((F.col("lang") == "en") & F.col("text").rlike("[0-9]{16}")).select("doc_id")


@query
def docs_like(spark, d):
    return read(spark, d, "documents").where(F.col("text").like("%License%") & F.col("source").startswith("src1")).select("doc_id", "source")


@query
def gram_join(spark, d):
    """Leading byte pairs of event types that are representative grams, with their events."""
    props = read(spark, d, "events").select("event_id", grams.gram_number(F.substring(F.encode("event_type", "UTF-8"), 1, 2)).alias("gram"))
    return props.join(F.broadcast(grams.gram_frequency(_benchmark_rs(spark, d))), "gram").groupBy("gram", "freq").agg(F.count(F.lit(1)).alias("events"))


@query
def order_notes_join(spark, d):
    """Lines by nation through a sort-merge join of the two large sides."""
    o, li = read(spark, d, "orders"), read(spark, d, "lineitem")
    j = li.hint("merge").join(o, li.l_orderkey == o.o_orderkey).join(read(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(read(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    return j.groupBy("n_name").agg(F.count(F.lit(1)).alias("lines"), F.countDistinct("o_orderkey").alias("orders"))


@query
def shuffle_hash_join(spark, d):
    """Events per user and type with a salted hash join."""
    e = read(spark, d, "events").withColumn("salt", F.pmod(F.xxhash64("event_id"), F.lit(8)))
    u = read(spark, d, "events").groupBy("user_id").agg(F.max("value").alias("top")).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(7))))
    j = e.join(u.hint("shuffle_hash"), ["user_id", "salt"])
    return j.groupBy("event_type").agg(F.count_if(F.col("value") == F.col("top")).alias("tops"))


@query
def verify_rlike(spark, d):
    return _ids(verify(corpora.html(spark, d), families.planted(spark), "rlike"), "page_id")


@query
def verify_contains(spark, d):
    """Pages whose markup has the first letters of their host's name."""
    p = read(spark, d, "pages").withColumn("word", F.regexp_extract("url", "([a-z]+)\\.example", 1))
    return p.where((F.col("word") != "") & F.contains("html", F.substring("word", 1, 4))).select("page_id", "word")


@query
def gap_pair_join(spark, d):
    """Pieces of a gap signature that lie within the gap: an equi-join with a range condition."""
    w = F.regexp_extract_all("text", F.lit("[^ ]+"), F.lit(0))
    t = read(spark, d, "conversations").select("conv_id", "turn", F.posexplode(w).alias("pos", "word"))
    a, b = t.where("word = 'the'").select("conv_id", "turn", F.col("pos").alias("pa")), t.where("word = 'of'").select("conv_id", "turn", F.col("pos").alias("pb"))
    return a.join(b, ["conv_id", "turn"]).where("pb between pa + 1 and pa + 4").groupBy("conv_id", "turn").agg(F.count(F.lit(1)).alias("pairs"))


@query
def alert_interval_join(spark, d):
    """Events of the same user within a day after an alert."""
    e = read(spark, d, "events").select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), "value")
    a = e.where("value >= 300").select(F.col("event_id").alias("alert_id"), "user_id", F.col("ts").alias("at"))
    return a.join(e, "user_id").where("ts > at and ts <= at + interval 1 day").groupBy("alert_id").agg(F.count(F.lit(1)).alias("followers"))


@query
def alert_asof(spark, d):
    """For every alert the user's last purchase before it: a window over the union, no self-join."""
    e = read(spark, d, "events").select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), "event_type", "value")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("purchase", last).where("value >= 300").select("event_id", F.coalesce("purchase", F.lit(-1)).alias("purchase"))


@query
def candidates_semi(spark, d):
    return read(spark, d, "documents").select("doc_id").join(_ids(_exact(corpora.prose(spark, d), _plain_index(spark, d))), "doc_id", "left_semi")


@query
def no_match_anti(spark, d):
    return read(spark, d, "documents").select("doc_id").join(match_benchmark_docs(spark, d), "doc_id", "left_anti")


@query
def dead_signatures(spark, d):
    """Signatures that no document matches."""
    s = families.passage_literal(spark, d).select("sig_id")
    m = match_benchmark_docs(spark, d).select(F.col("sig_id").alias("hit")).distinct()
    return s.join(m, s.sig_id == m.hit, "left_outer").where("hit is null").select("sig_id")


@query
def shared_grams(spark, d):
    """Pairs of signatures by the representative grams that they share (a few hundred grams at least)."""
    rs = _benchmark_rs(spark, d).select("sig_id", "gram")
    a, b = rs.alias("a"), rs.alias("b")
    return a.join(b, F.expr("a.gram = b.gram and a.sig_id < b.sig_id")).groupBy(F.col("a.sig_id").alias("s1"), F.col("b.sig_id").alias("s2")).agg(F.count(F.lit(1)).alias("shared")).where("shared >= 60")


@query
def gram_df(spark, d):
    """Distinct documents per source, and an estimate within bounds."""
    x = read(spark, d, "documents").groupBy("source").agg(F.countDistinct("doc_id").alias("docs"), F.approx_count_distinct("doc_id", 0.02).alias("est"))
    return x.select("source", "docs", (F.abs(F.col("est") - F.col("docs")) <= 0.15 * F.col("docs")).alias("close"))


@query
def load_quantiles(spark, d):
    """Quantiles of signatures per leaf under first-ranked allocation."""
    n = allocation_first(spark, d).groupBy("gram").agg(F.count(F.lit(1)).alias("n"))
    return n.agg(F.percentile("n", F.lit(0.5)).alias("median"), F.max("n").alias("most"), F.count(F.lit(1)).alias("leaves"))


@query
def longest_run(spark, d):
    """The longest run of digits of each page URL, leftmost on ties."""
    r = read(spark, d, "pages").select("page_id", F.posexplode(F.regexp_extract_all("url", F.lit("[0-9]+"), F.lit(0))).alias("no", "run"))
    w = Window.partitionBy("page_id").orderBy(F.desc(F.length("run")), "no")
    return r.withColumn("rn", F.row_number().over(w)).where("rn = 1").select("page_id", "run")


@query
def coverage_curve(spark, d):
    """Signatures first covered by each gram in rank order, and the running total."""
    best = _benchmark_rs(spark, d).select("sig_id", "gram").join(_rank(spark, d), "gram").groupBy("sig_id").agg(F.min("rank").alias("rank"))
    per = best.groupBy("rank").agg(F.count(F.lit(1)).alias("new"))
    return per.withColumn("covered", F.sum("new").over(Window.orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)))


@query
def match_gaps(spark, d):
    """Gaps between successive matching documents of a signature."""
    w = Window.partitionBy("sig_id").orderBy("doc_id")
    return match_benchmark_docs(spark, d).withColumn("gap", F.col("doc_id") - F.lag("doc_id", 1, -1).over(w))


@query
def moving_rate(spark, d):
    """Share of rule hits per event type over the last hundred events."""
    e = read(spark, d, "events").select("event_id", "event_type", "ts", (F.col("value") >= 300).cast("int").alias("hit"))
    w = Window.partitionBy("event_type").orderBy("ts", "event_id").rowsBetween(-99, 0)
    return e.select("event_id", F.round(F.avg("hit").over(w), 6).alias("rate"))


@query
def top_grams(spark, d):
    return grams.gram_profile(corpora.dialogue(spark, d), "raw").orderBy(F.desc("tf"), "gram").limit(20)


@query
def top_signatures(spark, d):
    return match_benchmark_docs(spark, d).groupBy("sig_id").agg(F.count(F.lit(1)).alias("docs")).orderBy(F.desc("docs"), "sig_id").limit(10)


@query
def matcher_diff(spark, d):
    """Rows in which automaton and nested-loop matcher differ: none."""
    a, b = baseline_automaton(spark, d), baseline_contains(spark, d)
    return a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count(F.lit(1)).alias("differences"))


@query
def family_union(spark, d):
    u = families.passage_literal(spark, d).unionByName(families.packet_rules(spark, d))
    return u.groupBy("family", "dialect").agg(F.count(F.lit(1)).alias("n"), F.max(F.length("pattern")).alias("longest"))


@query
def regexp_counts(spark, d):
    return read(spark, d, "documents").select("doc_id", F.regexp_count("text", F.lit("[0-9]+")).cast("long").alias("numbers"), F.length(F.regexp_replace("text", "[^\\n]", "")).cast("long").alias("breaks"))


@query
def url_hosts(spark, d):
    host = F.lower(F.regexp_extract("url", "://([^/?#]*)", 1))
    return read(spark, d, "pages").groupBy(host.alias("host")).agg(F.count(F.lit(1)).alias("pages"))


@query
def events_by_day(spark, d):
    e = read(spark, d, "events")
    return e.groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day"), F.weekday("ts").cast("long").alias("weekday")).agg(F.count(F.lit(1)).alias("events"), F.count_if(F.col("value") >= 300).alias("hits"))


@query
def props_grams(spark, d):
    """A field of the events' JSON properties."""
    return read(spark, d, "events").groupBy(F.get_json_object("props", "$.k").alias("k")).agg(F.count(F.lit(1)).alias("events"))


@query
def profile_sample(spark, d):
    """A hash sample that any engine can repeat: a tenth of the documents."""
    return read(spark, d, "documents").where(F.conv(F.substring(F.md5(F.col("doc_id").cast("string")), 1, 4), 16, 10).cast("long") % 10 == 0).select("doc_id", "lang")


@query
def dedupe_scan(spark, d):
    """Matches found by scanning each distinct text once."""
    items = corpora.prose(spark, d).withColumn("h", F.sha2("text", 256))
    once = items.groupBy("h").agg(F.min("item_id").alias("item_id"), F.first("text").alias("text"))
    m = match(once.select("item_id", "text", "h"), families.passage_literal(spark, d), AVS, engine="literal")
    back = m.join(once.select("item_id", "h"), "item_id").select("h", "sig_id").join(items.select("item_id", "h"), "h")
    return _ids(back.select("item_id", "sig_id"))


def _event_flags(spark, d):
    return read(spark, d, "events").select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), (F.floor(F.round(F.col("value") * 100) / 100).between(300, 539)).alias("is_candidate"))


@query
def rate_tumbling(spark, d):
    out = windowed_rate(_event_flags(spark, d), "6 hours")
    return out.select(F.unix_seconds("start").alias("start"), F.unix_seconds("end").alias("end"), "items", "candidates", "filter_rate")


@query
def rate_sliding(spark, d):
    out = windowed_rate(_event_flags(spark, d), "12 hours", "6 hours")
    return out.select(F.unix_seconds("start").alias("start"), "items", "candidates")


@query
def rate_session(spark, d):
    out = session_rate(_event_flags(spark, d), "user_id", "30 minutes")
    return out.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.max("items").alias("longest"), F.sum("candidates").alias("candidates"))


@query
def sweep_pivot(spark, d):
    """Events by type and quarter of a day, as a grid."""
    e = read(spark, d, "events").withColumn("q", F.concat(F.lit("q"), F.floor(F.hour("ts") / 6).cast("string")))
    return e.groupBy("event_type").pivot("q", ["q0", "q1", "q2", "q3"]).agg(F.count(F.lit(1))).na.fill(0)


QUERIES |= {f"workload_{k}": f for k, f in runs.WORKLOADS.items()}
