"""The pipeline's stages, each held against what it should do on the smallest tables."""

import re

import pytest
from pyspark.sql import functions as F

import corpus_pipeline as cp
from sigsieve.llm import mixing, piece_lattice, registry

DIR = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def steps(spark, tmp_path_factory):
    """Every stage's rows, written and read again."""
    docs, out = spark.read.parquet(f"{DIR}/documents.parquet"), []
    extra = spark.createDataFrame([(900_001, "1234 5678", "en", "src0", 9), (900_002, None, None, None, None), (900_003, "password = abcdefgh12345 the and of", "en", "src1", 35)], docs.schema)
    docs = docs.unionByName(extra)
    out.append(docs)
    for k, (_, stage) in enumerate(cp.STAGES):
        path = str(tmp_path_factory.mktemp("p") / str(k))
        stage(spark, docs, DIR).write.parquet(path)
        docs = spark.read.parquet(path)
        out.append(docs)
    return out


def test_names_and_columns(steps):
    assert [n for n, _ in cp.STAGES] == ["language ID", "MinHash near-dedup", "secret scans", "mixing sources to target weights", "SentencePiece encoding and decoding"]
    for df in steps[:-1]:
        assert df.columns == ["doc_id", "text", "lang", "source", "n_chars"]


def test_language_stage_drops_only_unreadable(steps):
    before, after = ({r.doc_id for r in df.select("doc_id").collect()} for df in steps[:2])
    assert before - after == {900_001, 900_002}


FOREIGN = (
    "Nel mezzo del cammin di nostra vita mi ritrovai per una selva oscura, che la diritta via era smarrita. Tutti gli esseri umani nascono liberi ed eguali in dignita e diritti, e sono dotati di ragione e di coscienza.",
    "Kaikki ihmiset syntyvät vapaina ja tasavertaisina arvoltaan ja oikeuksiltaan. Heille on annettu järki ja omatunto, ja heidän on toimittava toisiaan kohtaan veljeyden hengessä.",
    "Wszyscy ludzie rodzą się wolni i równi pod względem swej godności i swych praw. Są oni obdarzeni rozumem i sumieniem i powinni postępować wobec innych w duchu braterstwa.",
    "Bütün insanlar hür, haysiyet ve haklar bakımından eşit doğarlar. Akıl ve vicdana sahiptirler ve birbirlerine karşı kardeşlik zihniyeti ile hareket etmelidirler.",
    "deadbeef 0af3c9912ab ffe0 c0ffee badcafe feedface abcdef dcfe aaffbb ccddee fbfbfb decade faced bead dabbed facade " * 3,
)


@pytest.mark.parametrize("size", ["sf0.001", "sf0.01"])
def test_language_stage_drops_unlearned_languages_only(spark, size):
    docs = spark.read.parquet(f"/root/testdata/{size}/documents.parquet")
    extra = spark.createDataFrame([(800_000 + k, t, None, "src0", len(t)) for k, t in enumerate(FOREIGN)], docs.schema)
    kept = {r.doc_id for r in cp.identify_language(spark, docs.unionByName(extra), DIR).select("doc_id").collect()}
    assert kept == {r.doc_id for r in docs.select("doc_id").collect()}


def test_near_dedup_stage_equals_brute_force(steps):
    rows = {r.doc_id: r.text for r in steps[1].collect()}
    sets = {}
    for i, t in rows.items():
        w = re.findall("[^\x20\x09-\x0d]+", re.sub("[A-Z]", lambda m: m[0].lower(), t))
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()
    up = {i: i for i in sets}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    ids = sorted(sets)
    for x, a in enumerate(ids):
        for b in ids[x + 1 :]:
            n = len(sets[a] & sets[b])
            if n and 100 * n >= 75 * (len(sets[a]) + len(sets[b]) - n):
                p, q = root(a), root(b)
                up[max(p, q)] = min(p, q)
    assert {r.doc_id for r in steps[2].collect()} == {i for i in ids if root(i) == i}


def test_secret_stage_masks(steps):
    before, after = ({r.doc_id: r.text for r in df.collect()} for df in steps[2:4])
    assert before.keys() == after.keys() and after[900_003].startswith("[SECRET]")
    for i, t in after.items():
        assert t == before[i] or "[SECRET]" in t
        assert not re.search("[0-9a-f]{32}", t)


def test_mix_stage_follows_the_plan(steps):
    copies = {r.doc_id: r.copies for r in mixing.mix_report(steps[3]).collect()}
    got = {r.doc_id: r["count"] for r in steps[4].groupBy("doc_id").count().collect()}
    assert got == {i: c for i, c in copies.items() if c}


def test_last_stage_decodes(spark, steps):
    texts = {r.doc_id: r.text for r in steps[4].collect()}
    back = piece_lattice.detokenise(steps[5]).collect()
    assert len(back) == steps[4].count() and all(r.text == texts[r.doc_id] and r.exact for r in back)


def test_run_is_the_stages(spark):
    out = cp.run(spark, DIR)
    assert out.count() > 0 and out.where(~F.col("exact")).count() == 0


def test_registered_queries_cover_every_operator():
    assert [k.split("_")[0] for k in registry.QUERIES] == [f"op{n}" for n in range(1, 11)]
