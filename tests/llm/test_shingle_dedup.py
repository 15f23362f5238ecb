"""Near copies of the pipeline against all pairs by brute force."""

import random

import pytest

from linechart_spark.llm import shingle_dedup


def plain_shingles(text, size=5):
    w = text.lower().split()
    return {" ".join(w)} if len(w) < size else {" ".join(w[i : i + size]) for i in range(len(w) - size + 1)}


def plain_groups(texts):
    """Smallest identifier of each text's group, every pair compared."""
    sets, root = {i: plain_shingles(t) for i, t in texts.items()}, {i: i for i in texts}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(texts)
    for x, i in enumerate(ids):
        for j in ids[:x]:
            both = len(sets[i] & sets[j])
            if 5 * both >= 4 * (len(sets[i]) + len(sets[j]) - both):
                a, b = sorted((find(i), find(j)))
                root[b] = a
    return {i: find(i) for i in ids}


@pytest.fixture(scope="module")
def planted():
    """Families of 1 to 12 texts with zero to ten percent of their words changed, some lines shared by all."""
    rng = random.Random(3)
    vocabulary = [f"w{i}" for i in range(900)]
    shared = " ".join(rng.choice(vocabulary) for _ in range(30))
    out = []
    for size in (1, 2, 3, 5, 8, 12) * 4:
        base = [rng.choice(vocabulary) for _ in range(rng.choice((7, 40, 120, 400)))]
        for _ in range(size):
            share = rng.choice((0, 0.005, 0.02, 0.04, 0.1))
            out.append(" ".join(rng.choice(vocabulary) if rng.random() < share else w for w in base))
            if rng.random() < 0.3:
                out[-1] += "\n" + shared
    out += ["", "  ", "one", "ONE", "one two three four"]
    rng.shuffle(out)
    return dict(enumerate(out))


@pytest.mark.parametrize("crowd", [3, 64])
def test_no_pair_of_planted_texts_is_missed(spark, planted, crowd):
    docs = spark.createDataFrame(list(planted.items()), "doc_id long, text string")
    want = plain_groups(planted)
    assert 10 < len(set(want.values())) < len(want)
    got = {r.doc_id: r.component_id for r in shingle_dedup.near_copies(docs, crowd, 2 if crowd == 3 else 256).collect()}
    assert got == want


def test_stage_drops_word_edits_and_keeps_the_rest(spark):
    """Documents 2 and 547, 1 and 1302, 0 and 7818 of sf0.1 are word edits that differ in 4 to 9 bits."""
    import corpus_pipeline

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").unionByName(
        spark.read.parquet("/root/testdata/sf0.1/documents.parquet").where("doc_id in (0, 1, 2, 547, 1302, 7818)").selectExpr(
            "doc_id + 1000000 AS doc_id", "text", "lang", "source", "n_chars"
        )
    )
    texts = {r.doc_id: r.text or "" for r in docs.collect()}
    kept = {r.doc_id for r in dict(corpus_pipeline.STAGES)["simhash_near_dedup"](spark, docs, "").collect()}
    assert kept == set(plain_groups(texts).values())
    assert not kept & {1000547, 1001302, 1007818}


@pytest.mark.parametrize("tile_bytes", [None, 40_000])
def test_links_written_do_not_grow_with_the_square_of_a_group(spark, monkeypatch, tile_bytes):
    """Eighty edits of one text, most pairs just beyond the similarity: sketches leave nearly all of them open."""
    rng = random.Random(5)
    base = [f"w{rng.randrange(5000)}" for _ in range(1028)]
    texts = {}
    for i in range(80):
        words = list(base)
        for at in rng.sample(range(1028), 13):
            words[at] = f"x{i}-{at}"
        texts[i] = " ".join(words)
    counts, stored = [], shingle_dedup.stored

    def counted(df):
        found = stored(df)
        if found.columns == ["a", "b"]:
            counts.append(found.distinct().count())
        return found

    monkeypatch.setattr(shingle_dedup, "stored", counted)
    if tile_bytes:
        monkeypatch.setattr(shingle_dedup, "TILE_BYTES", tile_bytes)
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = {r.doc_id: r.component_id for r in shingle_dedup.near_copies(docs).collect()}
    want = plain_groups(texts)
    assert got == want and 1 < len(set(want.values())) < 80
    assert counts and max(counts) <= 4 * len(texts)


def test_narrow_tables_are_written_in_few_files(spark, monkeypatch):
    """Every file of a local folder costs processes that its executor starts: links of few rows come in few files."""
    from linechart_spark.llm import components

    rng = random.Random(6)
    texts = {}
    for family in range(40):
        base = [f"w{rng.randrange(5000)}" for _ in range(300)]
        for i in range(8):
            words = list(base)
            words[rng.randrange(300)] = f"x{family}-{i}"
            texts[len(texts)] = " ".join(words)
    files, stored = [], shingle_dedup.stored

    def counted(df):
        found = stored(df)
        if set(found.columns) in ({"a", "b"}, {"fp", "root"}, {"fp", "key"}, {"print", "lead"}):
            files.append(len(found.inputFiles()))
        return found

    monkeypatch.setattr(shingle_dedup, "stored", counted)
    monkeypatch.setattr(components, "stored", counted)
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    held = {"spark.sql.shuffle.partitions": "32", "spark.sql.adaptive.coalescePartitions.enabled": "false"}
    before = {k: spark.conf.get(k) for k in held}
    try:
        for k, v in held.items():
            spark.conf.set(k, v)
        got = {r.doc_id: r.component_id for r in shingle_dedup.near_copies(docs).collect()}
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
    assert got == plain_groups(texts) and len(set(got.values())) == 40
    assert len(files) > 10 and max(files) == 1
