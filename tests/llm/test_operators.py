"""Training-data operators on small tables: nulls, empty and long texts, ties, repeated rows, empty tables, clashing columns."""

import hashlib
import zlib

import duckdb
import numpy as np
from calcunits import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from calcunits.llm import bag_minhash, ctw, exact_dedup, fuzzy_lines, language_id, leaders, metric_join, packing, pieces, sharding, token_counts
from calcunits.llm.bpe import ByteBPE
from calcunits.llm.common import components, cut, new_path

BPE, SP = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("piece_bpe_32k.model")
LONG = " ".join(f"w{i}" for i in range(3000))
NEAR = LONG.replace("w17 ", "other ")
ROWS = [(1, "Hello  world, it is.\nHello  world, it is.", "en", 5), (2, "Hello world,\tit is. Hello world, it is.", "en", 5), (3, None, None, None), (4, "", "de", 1), (None, "x", "fr", 0),
        (5, LONG, "en", 1), (6, NEAR, "en", 1), (6, NEAR, "en", 1), (7, "été <|endoftext|> ß", "fr", 2), (8, "12 34 !!", "de", 2)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(ROWS, "doc_id bigint, text string, lang string, keep_id bigint")


@pytest.fixture(scope="module")
def empty(docs):
    return docs.limit(0)


def _rows(df):
    return sorted((tuple(r) for r in df.collect()), key=repr)


def _sql(docs, sql, name="documents"):
    c = duckdb.connect()
    c.register(name, docs.toArrow())
    return sorted(c.sql(sql).fetchall(), key=repr)


@pytest.mark.parametrize("salts", [64, 2, 1])
def test_exact_groups(docs, monkeypatch, salts):
    monkeypatch.setattr(exact_dedup, "SALTS", salts)
    monkeypatch.setattr(exact_dedup, "CHUNK", 2)
    many = docs.unionByName(docs.where("doc_id = 6 or doc_id is null")).unionByName(docs.where("doc_id is null")).repartition(5)
    for some in (docs, many):
        assert _rows(exact_dedup.duplicate_groups(some)) == _sql(some, exact_dedup.SQL)
    kept = exact_dedup.drop_copies(docs)
    assert kept.columns == docs.columns and sorted(r["doc_id"] or -1 for r in kept.collect()) == [-1, 1, 3, 5, 6, 7, 8]
    odd = docs.withColumns({"_row": F.lit(1), "norm": F.lit("x"), "salt": F.create_map(F.lit("a"), "doc_id"), "digest": F.array(F.lit(1))})
    assert exact_dedup.drop_copies(odd).columns == odd.columns and exact_dedup.drop_copies(odd).count() == 7


def test_empty_tables(empty, spark):
    for out in (exact_dedup.duplicate_groups(empty), exact_dedup.drop_copies(empty), bag_minhash.near_groups(empty), fuzzy_lines.clean(empty), ctw.score(empty), language_id.identify(empty),
                packing.pack(empty, BPE), pieces.encode_digests(empty, SP), token_counts.token_counts(empty, BPE, new_path(spark, "t"))):
        assert out.count() == 0
    assert metric_join.near_vectors(spark.createDataFrame([], "vec_id bigint, embedding array<float>, label int")).count() == 0


def test_token_counts_use_the_cache(docs, spark):
    cache = new_path(spark, "cache")
    first = _rows(token_counts.token_counts(docs, BPE, cache))
    stored = spark.read.parquet(cache).count()
    assert stored == len({t or "" for _, t, _, _ in ROWS})
    assert _rows(token_counts.token_counts(docs, BPE, cache)) == first and spark.read.parquet(cache).count() == stored
    exact = ByteBPE(BPE).exact
    for doc, n_bytes, n, over in first:
        text = next(t or "" for i, t, _, _ in ROWS if i == doc)
        assert (n_bytes, n, over) == (len(text.encode()), len(exact.encode(text, add_special_tokens=False).ids), n > 512)


@settings(max_examples=300, deadline=None)
@given(st.text(alphabet=st.one_of(st.characters(max_codepoint=0x17F), st.sampled_from(" \n\t'sé<|endoftext|>  Ω中🙂")), max_size=60))
def test_ids_are_those_of_the_library(text):
    own = _encoder()
    assert own.ids([text])[0].tolist() == own.exact.encode(text, add_special_tokens=False).ids


def _encoder(made=[]):  # noqa: B006
    if not made:
        made.append(ByteBPE(BPE))
    return made[0]


def test_packing_is_a_round_trip(docs):
    rows = packing.pack(docs, BPE).collect()
    exact, seen, used = _encoder().exact, {}, {}
    for r in rows:
        text = next(t or "" for i, t, _, _ in ROWS if i == r["doc_id"])
        ids = np.array([*exact.encode(text, add_special_tokens=False).ids, 2], "<u4")
        assert zlib.crc32(ids[r["start"] : r["start"] + r["length"]].tobytes()) == r["ids_crc32"]
        seen[r["doc_id"]] = seen.get(r["doc_id"], 0) + r["length"] / (2 if r["doc_id"] == 6 else 1) / len(ids)
        used.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    assert all(abs(v - 1) < 1e-9 for v in seen.values()) and len(seen) == 9
    for places in used.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= 1024


def test_best_fit_closes_the_fullest():
    fit = packing.BestFit(10, 2)
    assert [fit.add(n) for n in (7, 5, 6, 5, 4, 1)] == [(0, 0), (1, 0), (2, 0), (1, 5), (2, 6), (3, 0)]


def test_loose_bins_stay_open(spark):
    """300 bins of 700 tokens and 300 of 300 fill 300 sequences."""
    loose = spark.createDataFrame([(i, 700 if i < 300 else 300) for i in range(600)], "bin bigint, used bigint").coalesce(1).sortWithinPartitions(F.desc("used"), "bin")
    moved = loose.mapInArrow(packing._merge(1024), "bin long, merged long, shift long")
    assert moved.select("merged").distinct().count() == 300
    assert {r["shift"] for r in moved.collect()} == {0, 700}


def test_sentencepiece_spans(docs):
    import sentencepiece

    library = sentencepiece.SentencePieceProcessor(model_file=SP)
    for doc, n, ids_sha, text_sha, covered in _rows(pieces.encode_digests(docs, SP)):
        text = next(t or "" for i, t, _, _ in ROWS if i == doc)
        ids = library.encode(text, add_eos=True)
        assert (n, ids_sha) == (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest())
        assert text_sha == hashlib.sha256(library.decode(ids).encode()).hexdigest() and covered == len(text.encode())
    for r in pieces.encode_with_spans(docs, SP).collect():
        text = next(t or "" for i, t, _, _ in ROWS if i == r["doc_id"]).encode()
        assert b"".join(text[a:b] for a, b in zip(r["first_byte"], r["end_byte"], strict=True)) == text
    again = pieces.decode(pieces.encode_with_spans(docs, SP), SP)
    assert {r["doc_id"]: r["decoded"] for r in again.collect()}[7] == ROWS[8][1]


def test_character_map_takes_the_longest_prefix():
    # a trie of the one key "a" with the value 0, whose replacement is "bc"
    units = [0] * 256
    units[0] = (1 << 10) | 0
    units[1 ^ ord("a")] = (2 << 10) | (1 << 8) | ord("a")
    units[1 ^ ord("a") ^ 2] = 1 << 31
    blob = len(units) * 4
    n = pieces.Normaliser(blob.to_bytes(4, "little") + np.array(units, "<u4").tobytes() + b"bc\0", True, True, True)
    text, source = n.run(b"  xa  a ")
    assert text.decode() == "▁xbc▁bc" and source.tolist() == [0, 0, 0, 2, 3, 3, 4, 4, 4, 6, 6, 7]


def test_near_documents(docs):
    got = {r["doc_id"]: r["class_id"] for r in bag_minhash.near_groups(docs).collect()}
    assert got[5] == got[6] == 5 and got[1] == got[2] == 1 and got[3] == 3 and got[4] == 4 and got[None] is None


def test_signatures_agree_as_often_as_multisets_overlap():
    h = np.arange(1, 301, dtype=np.uint64)
    a, b = np.where(h <= 200, 3, 1), np.where(h > 100, 2, 3)
    weight = np.concatenate([a, b]).astype(np.int64)
    got = bag_minhash.signatures(np.repeat([0, 1], 300), np.concatenate([h, h]), weight, 2, 4000)
    assert abs((got[0] == got[1]).mean() - np.minimum(a, b).sum() / np.maximum(a, b).sum()) < 0.04


def test_components_of_a_path_and_a_star(spark):
    links = [(i, i + 1) for i in range(20)] + [(100, 200 + i) for i in range(30)] + [(None, 1), (7, 7)]
    got = dict(_rows(components(spark.createDataFrame(links, "a bigint, b bigint"), "a", "b")))
    assert got == {i: 0 for i in range(21)} | {100: 100} | {200 + i: 100 for i in range(30)}


def test_fuzzy_lines(spark):
    line = "the quick brown fox jumps over the lazy dog and runs away from the very slow cat again and again until night"
    texts = [(1, f"{line}\n\nshort\n{line}"), (2, f"{line.replace('quick', 'quiet')}\nshort\nown words here"), (None, "own words here"), (3, None)]
    got = {r["doc_id"]: r["text"] for r in fuzzy_lines.clean(spark.createDataFrame(texts, "doc_id bigint, text string")).collect()}
    assert got == {1: f"{line}\n\nshort", 2: "own words here", None: "", 3: ""}


def test_cuts_broadcast_small_sides_only(spark, monkeypatch):
    """A table that compresses well is far below the threshold of the session as a file and far above it on the driver."""
    store = spark._jsparkSession.sharedState().statusStore()
    before = store.executionsCount()
    rows = cut(spark.range(400_000).select("id", F.col("id").alias("root")), "rows")
    cut(rows.join(rows.withColumnRenamed("root", "other"), "id"), "joined")
    # the result is joined with the lines that go outside of a cut
    monkeypatch.setattr(fuzzy_lines, "dropped_lines", lambda docs, *_: docs.select("doc_id", *fuzzy_lines._row_key(F.col("text")), F.lit(0).alias("pos")))
    fuzzy_lines.clean(spark.createDataFrame([(1, "a line\nanother one")], "doc_id bigint, text string")).collect()
    ran = store.executionsList(before, 100)
    plans = [ran.apply(k).physicalPlanDescription() for k in range(ran.size())]
    assert all("SortMergeJoin" in p and "BroadcastHashJoin" not in p for p in (plans[1], plans[-1]))


def test_lines_of_rows_that_share_an_id(spark):
    """Repeated and null ids: a row loses lines of its own only, as in brute force; rows that repeat id and text get one result."""
    line = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu"
    near = "one very long line about nothing that many rows share but for a single word at its end, so that it links: "
    rows = [(1, f"{line}\nunique line number one here"), (1, f"another unique text first\n{line}"), (None, f"only here\n{line}"), (None, f"{line}\nonly there"), (2, near + "first"), (3, f"x\n{near}other"),
            (4, "twice"), (4, "twice"), (5, ""), (6, None), (7, "ab\nab\n\n\nab"), (8, "é" * 7 + "\n" + "é" * 7 + "x")]
    got = fuzzy_lines.clean(spark.createDataFrame(rows, "doc_id bigint, text string").withColumns({"mark": F.lit(1), "gone": F.lit("x")}))
    kept = sorted(((r["doc_id"], r["text"], r["n_lines"], r["n_kept"]) for r in got.collect()), key=repr)
    texts = [t for i, t, _, _ in kept if i in (1, None)]
    assert sum(line in t for t in texts) == 1 and all(any(u in t for t in texts) for u in ("unique line number one here", "another unique text first", "only here", "only there"))
    rest = [r for r in kept if r[0] not in (1, None)]
    assert rest == sorted([(2, near + "first", 1, 1), (3, "x", 2, 1), (4, "twice", 1, 1), (4, "twice", 1, 1), (5, "", 1, 1), (6, "", 1, 1), (7, "ab\n\n", 5, 3), (8, "é" * 7 + "\n" + "é" * 7 + "x", 2, 2)], key=repr)


def test_lines_equal_brute_force(spark):
    """Every pair of distinct lines of the smallest documents, by sets of shingles."""
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    where: dict = {}
    for r in docs.collect():
        for i, x in enumerate((r["text"] or "").split("\n")):
            if x.strip(" \t\n\x0b\x0c\r"):
                where.setdefault(x, []).append((r["doc_id"], i))
    lines = list(where)
    sets = [frozenset(x[i : i + 8] for i in range(max(1, len(x) - 7))) for x in lines]
    root = list(range(len(lines)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(lines)):
        for b in range(a):
            if min(len(sets[a]), len(sets[b])) >= 0.8 * max(len(sets[a]), len(sets[b])) and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
                root[find(a)] = find(b)
    groups: dict = {}
    for k, x in enumerate(lines):
        groups.setdefault(find(k), []).extend(where[x])
    gone = sorted(p for places in groups.values() for p in places if p != min(places))
    got = sorted((r["doc_id"], r["pos"]) for r in fuzzy_lines.dropped_lines(docs).collect())
    assert got == gone


def test_pairs_of_buckets_go_in_rounds(spark, monkeypatch):
    """Pairs of small buckets and of refined ones are made and verified in rounds of a bounded size, none twice; the links are those of one round."""
    buckets = [range(0, 16), range(100, 116), range(200, 220)]
    rows = [(0, k, rep, 1, min(bucket)) for k, bucket in enumerate(buckets) for rep in bucket]
    members = spark.createDataFrame(rows, "band int, key long, rep long, n long, leader long")

    def verified(pairs):
        asked.append([tuple(r) for r in pairs.collect()])
        return pairs.where("b - a = 4")

    def codes(some):
        return some.select("rep", F.array(F.floor(F.col("rep") / 100)).alias("codes"))

    for most, n in ((0, 0), (60, 8)):
        asked = []
        got = _rows(leaders.linked_components(members, verified, codes, 0.8, leaders.rare_codes, 8, most))
        assert got == sorted(((rep, min(bucket) + (rep - min(bucket)) % 4) for bucket in buckets for rep in bucket), key=repr)
        pairs = [pair for some in asked for pair in some]
        assert len(set(pairs)) == len(pairs) and len(asked) >= n
        assert not most or max(map(len, asked[1:])) < 2 * most


def test_sketches_leave_few_pairs_to_joins(spark, monkeypatch):
    """Nodes that meet in several buckets: the joins make near pairs only, in whole buckets each one once, whether buckets are refined or not."""
    rows = [(band, 0, rep, 1, 0) for band in range(5) for rep in range(40)]
    members = spark.createDataFrame(rows, "band int, key long, rep long, n long, leader long")
    # 0 to 9, 20 to 29 and so on are chains; the others are far from all
    value = F.when(F.floor(F.col("rep") / 10) % 2 == 0, F.col("rep")).otherwise(F.col("rep") * 100)
    sketches = leaders.Sketches(spark.range(40).select(F.col("id").alias("rep")).withColumn("v", value), lambda x, y: F.abs(F.col(f"v{x}") - F.col(f"v{y}")).cast("double"), 2.0)
    made, near = [], leaders._near_pairs

    def counted(few, sketches):
        made.append(near(few, sketches).count())
        return near(few, sketches)

    def verified(pairs):
        asked.extend(tuple(r) for r in pairs.collect())
        return pairs.where("b - a = 1")

    monkeypatch.setattr(leaders, "_near_pairs", counted)
    for whole in (1000, 1):
        asked = []
        got = _rows(leaders.linked_components(members, verified, lambda some: some.select("rep", F.array(F.lit(7)).alias("codes")), 0.8, leaders.rare_codes, whole, 0, sketches))
        assert got == sorted(((rep, rep // 10 * 10) for rep in [*range(10), *range(20, 30)]), key=repr)
        assert len(set(asked)) == len(asked) and all(b - a <= 2 for a, b in asked)
    # of a chain of ten, 17 pairs are at most 2 apart; 0 and 1 are of one component by then
    assert made == [17 - 1 + 17, 0]


def test_refined_buckets_meet_leaders_once(spark, monkeypatch):
    """Later rounds hold no member that was a leader of the bucket before, so the joins make no pair twice."""
    rows = [(0, 0, rep, 1, 0) for rep in range(60)]
    members = spark.createDataFrame(rows, "band int, key long, rep long, n long, leader long")
    made, held, pairs_of = [], [], leaders._pairs

    def counted(now, before, *rest):
        held.append((before, now.agg(F.min("nth")).head()[0]))
        made.extend(tuple(r) for r in pairs_of(now, before, *rest).collect())
        return pairs_of(now, before, *rest)

    monkeypatch.setattr(leaders, "_pairs", counted)
    got = _rows(leaders.linked_components(members, lambda pairs: pairs.where("b - a = 4"), lambda some: some.select("rep", F.array(F.lit(7)).alias("codes")), 0.8, leaders.rare_codes))
    assert got == sorted(((rep, rep % 4) for rep in range(60)), key=repr)
    assert len(held) == 2 and all(least > before for before, least in held)
    assert len(set(made)) == len(made)


def test_marks_are_made_once_a_row(spark):
    """The marks of a row are made of its whole text below the step that splits it, not once a line."""
    plan = fuzzy_lines.lines_of(spark.createDataFrame([(1, "a\nb")], "doc_id bigint, text string"))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.index("Generate") < plan.index("xxhash64")


def test_buckets_of_the_same_lines_are_one(spark, monkeypatch):
    """Near lines share many bands, but meet in one bucket; the codes of a line are made once, however many pairs it has."""
    seen, made, linked, coded = [], [], fuzzy_lines.linked_components, fuzzy_lines._coded
    monkeypatch.setattr(fuzzy_lines, "linked_components", lambda members, *rest: seen.extend(members.select("key", "rep").collect()) or linked(members, *rest))
    monkeypatch.setattr(fuzzy_lines, "_coded", lambda *args: made.append(coded(*args)) or made[-1])
    long = " ".join(f"word{i * i}" for i in range(150))
    texts = [(1, long), (2, f"{long} x"), (3, "a line of its own that is like no other")]
    got = fuzzy_lines.clean(spark.createDataFrame(texts, "doc_id bigint, text string"))
    assert sorted((r["doc_id"], r["n_kept"]) for r in got.collect()) == [(1, 1), (2, 0), (3, 1)]
    assert len(seen) == 2 and made


def test_components_on_the_driver_equal_those_by_joins(spark):
    links = [(i, i + 1) for i in range(20)] + [(100, 200 + i) for i in range(30)] + [(7, 7), (219, 15), (1 << 40, 5000), (1 << 40, 5001)]
    table = spark.createDataFrame([link for link in links if link[0] != link[1]], "a bigint, b bigint")
    got = leaders._local_components(table.toArrow()).to_pylist()
    assert sorted(((r["node"], r["root"]) for r in got), key=repr) == _rows(components(table, "a", "b"))
    assert leaders._local_components(table.limit(0).toArrow()).num_rows == 0


def test_rare_codes_explode_the_first_ones_only(spark):
    """What lies beyond the prefix is not made into rows: of ten codes the first three count, the own codes of a node being the first."""
    rows = [(1, list(range(10))), (2, list(range(10))), (3, [*range(9), 99])]
    found = leaders.rare_codes(spark.createDataFrame(rows, "rep long, codes array<long>"), 0.8)
    assert _rows(found.select("rep", "key", "pos")) == sorted([(1, 9, 0), (1, 0, 1), (1, 1, 2), (2, 9, 0), (2, 0, 1), (2, 1, 2), (3, 0, 1), (3, 1, 2)], key=repr)
    assert "slice(" in found._jdf.queryExecution().optimizedPlan().toString()


def _joins(df):
    return df._jdf.queryExecution().optimizedPlan().toString().count("Join ")


def test_codes_and_buckets_make_no_row_in_a_join(spark):
    """Rows made by joins are one a node: codes are counted without a join, and a node meets its sketch once, however many buckets it is in."""
    codes = spark.createDataFrame([(rep, [*range(20), 100 + rep // 2]) for rep in range(8)], "rep long, codes array<long>")
    found = leaders.rare_codes(codes, 0.8)
    assert _joins(found) == 0
    # 100 and so on are of two nodes and come first, then the codes of all
    assert _rows(found.select("key", "rep", "n", "pos")) == sorted(((key, rep, 21, pos) for rep in range(8) for pos, key in enumerate([100 + rep // 2, 0, 1, 2, 3])), key=repr)
    few = spark.createDataFrame([(band, 7 * band, rep, 5 * rep, rep % 2) for band in range(3) for rep in range(4)], "band int, key long, rep long, root long, top long")
    sketches = leaders.Sketches(spark.range(4).select(F.col("id").alias("rep"), (F.col("id") * 2).alias("v")), lambda x, y: F.lit(0.0), 1.0)
    met = leaders._sketched(few, sketches)
    assert _joins(met) == 1 and met._jdf.queryExecution().optimizedPlan().toString().index("Generate") < met._jdf.queryExecution().optimizedPlan().toString().index("Join ")
    at = {band: spark.sql(f"select xxhash64({band}, {7 * band}L)").first()[0] for band in range(3)}
    got = [(r["rep"], r["root"], r["top"], r["v"], r["at"], tuple(sorted(r["meets"]))) for r in met.collect()]
    assert sorted(got) == sorted((rep, 5 * rep, rep % 2, 2 * rep, at[band], tuple(sorted(at.values()))) for band in range(3) for rep in range(4))


def test_near_documents_equal_brute_force(spark):
    """Classes of the smallest documents against every pair of shingle multisets."""
    from collections import Counter

    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    bags = {}
    for r in docs.collect():
        words = bytes(c + 32 if 65 <= c <= 90 else c for c in (r["text"] or "").encode()).split()
        bags[r["doc_id"]] = Counter(tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))) if words else Counter()
    ids = sorted(bags)
    root = {i: i for i in ids}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for n, a in enumerate(ids):
        for b in ids[:n]:
            x, y = bags[a], bags[b]
            if x and y and (x & y).total() >= 0.8 * (x | y).total():
                hi, lo = sorted((find(a), find(b)), reverse=True)
                root[hi] = lo
    got = {r["doc_id"]: r["class_id"] for r in bag_minhash.near_groups(docs).collect()}
    assert got == {i: find(i) for i in ids}


def test_words_of_alternating_patterns_differ():
    """Words whose polynomial hashes modulo 2^64 are equal."""
    from calcunits.llm.words import chunks

    bits = [bin(i).count("1") & 1 for i in range(4096)]
    for n in (1024, 2048, 4096):
        pair = [bytes(97 + (b ^ flip) for b in bits[:n]) for flip in (0, 1)]
        found, _ = next(chunks([b" ".join(pair)])).words()
        assert len(set(found.tolist())) == 2


def test_base_columns_and_texts_with_nul(spark):
    """Word counts by plain Python, and that a NUL inside a text is not its end."""
    from math import log10

    rows = [(1, "a b A"), (2, "b c\x00c"), (3, None), (4, "zz b"), (5, " "), (None, "a"), (1, "a b A"), (11, "new words b")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    held = lambda i: i is not None and zlib.crc32(str(i).encode()) % 7 == 2
    tokens = lambda t: [w.lower() for w in (t or "").split()] + ["<end>"]
    count: dict = {}
    for i, t in rows:
        if not held(i):
            for w in tokens(t):
                count[w] = count.get(w, 0) + 1
    total, kinds = sum(count.values()), len(count)
    got = ctw.score(df).collect()
    want = sorted((str(i), held(i), len(tokens(t)), sum(w in count for w in tokens(t)), total, round(sum(log10((count.get(w, 0) + 1) / (total + kinds + 1)) for w in tokens(t)), 9)) for i, t in rows)
    assert sorted((str(r["doc_id"]), r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 9)) for r in got) == want


def test_a_task_that_holds_little_gives_the_same_counts(docs, monkeypatch):
    batches = docs.where("doc_id < 6").select(F.coalesce("text", F.lit("")).alias("text"), F.lit(False).alias("held_out"), F.lit(0).alias("block")).toArrow().to_batches()

    def counts():
        out: dict = {}
        parts = list(ctw._needs(3)(iter(batches)))
        for p in parts:
            for code, n in zip(p.column("code").to_pylist(), p.column("n").to_pylist(), strict=True):
                out[code] = out.get(code, 0) + n
        return len(parts), out

    once = counts()
    monkeypatch.setattr(ctw, "HELD", 16)
    monkeypatch.setattr("calcunits.llm.words.CHUNK", 64)
    often = counts()
    assert once[0] == 1 < often[0] and once[1] == often[1]


def test_pipeline_against_plain_python(spark, tmp_path):
    """Kept documents by sets of words; the packed pieces of each of them in order."""
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    rng = np.random.default_rng(8)
    words = {"en": "the of and with that have this from".split(), "de": "der die und nicht mit eine auf ist".split()}
    rows = [(i, " ".join(rng.choice(words["en" if i % 2 else "de"], 60)), "en" if i % 2 else "de", "s", 0) for i in range(40)]
    rows += [(100, rows[3][1], "en", "s", 0), (101, rows[4][1].replace(" ", "  "), "de", "s", 0), (102, rows[5][1] + " extra", "en", "s", 0), (103, "12 34", "en", "s", 0), (104, None, "en", "s", 0), (105, "", "de", "s", 0)]
    spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint").write.parquet(f"{tmp_path}/documents.parquet")
    got = corpus_pipeline.run(spark, str(tmp_path)).collect()
    assert {r["doc_id"] for r in got} == set(range(40))
    exact = _encoder().exact
    for i in range(40):
        ids = [*exact.encode(rows[i][1], add_special_tokens=False).ids, 2]
        pieces_of = sorted((r["start"], r["length"]) for r in got if r["doc_id"] == i)
        assert sum(n for _, n in pieces_of) == len(ids)


def test_vectors(spark):
    rng = np.random.default_rng(5)
    base = rng.normal(size=(40, 8))
    rows = [(i, [float(x) for x in np.float32(base[i % 40] + rng.normal(size=8) * 0.05 * (i % 3))], i % 2) for i in range(120)]
    rows += [(200, rows[0][1], 0), (201, [0.0] * 8, 0), (202, None, 0), (203, [float("nan")] + [1.0] * 7, 1), (204, rows[0][1], None), (205, [None] + [1.0] * 7, 1)]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, label int")
    want = _sql(df, metric_join.SQL, "embeddings")
    assert _rows(metric_join.near_vectors(df)) == want and any(r[1] for r in want)
    metric_join.CELL, metric_join.SLICE, old = 10, 15, (metric_join.CELL, metric_join.SLICE)
    try:
        assert _rows(metric_join.near_vectors(df)) == want
    finally:
        metric_join.CELL, metric_join.SLICE = old


def test_vectors_that_visit_most_cells(spark, monkeypatch):
    """In many dimensions a vector visits most cells: rounds send as many vectors as there are or so, no table holds the visits, and results equal SQL."""
    rng = np.random.default_rng(6)
    base = rng.normal(size=(300, 48))
    many = np.concatenate([base, base[:60] + rng.normal(size=(60, 48)) * 0.1, base[7] + rng.normal(size=(40, 48)) * 0.08]).astype(np.float32)
    df = spark.createDataFrame([(i, x.tolist(), i % 2 if i < 300 else i % 60 % 2) for i, x in enumerate(many)] + [(900, many[3].tolist(), 1)], "vec_id bigint, embedding array<float>, label int")
    want = _sql(df, metric_join.SQL, "embeddings")
    held, dealt = [], []

    def cut(table, name, inner=metric_join.cut):
        out = inner(table, name)
        held.append(out.count())
        return out

    def rounds(pivots, reach, turn, n, inner=metric_join._dealt):
        run = inner(pivots, reach, turn, n)
        vectors = spark.read.parquet(path).select("label", "embedding", "rep", "copies", "dim")
        dealt.append(vectors.mapInArrow(run, "label long, embedding array<float>, rep long, copies long, dim int, cell int, part int, home boolean").count())
        return run

    for name, value in {"CELL": 8, "SLICE": 12, "LEAST_ROUND": 1}.items():
        monkeypatch.setattr(metric_join, name, value)
    path = new_path(spark, "vectors")
    vectors = df.select(F.col("label").cast("long"), "embedding").groupBy("label", "embedding").count()
    vectors.select("label", "embedding", F.monotonically_increasing_id().alias("rep"), F.lit(1).cast("long").alias("copies"), F.lit(48).alias("dim")).write.parquet(path)
    monkeypatch.setattr(metric_join, "cut", cut)
    monkeypatch.setattr(metric_join, "_dealt", rounds)
    assert _rows(metric_join.near_vectors(df)) == want and sum(r[1] > 10 for r in want) >= 20
    assert max(held) <= 401 and len(dealt) > 3 and sum(dealt) > 3 * 401 and max(dealt) < 2 * 401


def test_sharding_is_even_and_moves_little(docs, spark):
    records = sharding.slotted(docs, slots=64)
    size, rows = sharding.slot_sizes(records, 64)
    plan = sharding.plan(size, 3)
    path = new_path(spark, "map")
    plan.save(spark, path)
    grown = sharding.rebalance(plan, size, 4)
    grown.save(spark, path)
    assert sharding.load(spark, path) == grown and sharding.load(spark, path, 1) == plan
    out = sharding.assign(records, plan, rows).collect()
    for k in range(3):
        places = sorted(r["slot"] for r in out if r["shard"] == k)
        assert places == list(range(len(places)))
    even = sharding.plan([5] * 400, 4)
    moved = sum(a != b for a, b in zip(even.owner, sharding.rebalance(even, [5] * 400, 5).owner, strict=True))
    assert moved <= 82


def test_language_of_held_out_rows(spark):
    words = {"en": "the of and with that have this from", "de": "der die und nicht mit eine auf ist", "fr": "le la des les est dans que pour", "es": "el los las una por con para como"}
    rng = np.random.default_rng(3)
    rows = [(i, " ".join(rng.choice(words[k].split(), 30)), k) for i, k in enumerate(list(words) * 60)]
    df = spark.createDataFrame([*rows, (1000, None, "en"), (1001, "12 !", "en")], "doc_id bigint, text string, lang string")
    got = {r["doc_id"]: r for r in language_id.identify(df).collect()}
    assert sum(got[i]["lang_pred"] == k for i, _, k in rows) >= 238
    assert got[1000]["lang_pred"] == got[1001]["lang_pred"] == "und"
    assert all(0 <= r["score"] <= 1 and r["held_out"] == (zlib.crc32(str(i).encode()) % 4 == 2) for i, r in got.items())
    assert language_id.keep_known(df).count() == 240


def test_copies_do_not_crowd_out_a_language(spark, monkeypatch):
    """4,000 copies of one French text and ten others: the sample has distinct texts of each language."""
    monkeypatch.setattr(language_id, "ROWS_PER_LANG", 8)
    words = {"en": "the of and with that have this from".split(), "fr": "le la des les est dans que pour".split()}
    rng = np.random.default_rng(4)
    own = [(" ".join(rng.choice(words[k], 30)), k) for k in ["en"] * 40 + ["fr"] * 10]
    copies = spark.range(4000).select(F.lit(" ".join(words["fr"] * 4)).alias("text"), F.lit("fr").alias("lang"))
    df = spark.createDataFrame(own, "text string, lang string").union(copies).withColumn("doc_id", F.monotonically_increasing_id())
    wrong = language_id.identify(df).join(df.select("doc_id", "lang"), "doc_id").where("lang_pred <> lang")
    assert wrong.count() == 0


def test_whole_texts_are_learned_from(spark):
    """French texts of 20,000 characters open with 4,500 in English, more than any prefix that was learned from."""
    words = {"en": "the of and with that have this from".split(), "fr": "le la des les est dans que pour".split()}
    rng = np.random.default_rng(6)
    prose = lambda k, n: " ".join(rng.choice(words[k], n))
    rows = [(i, prose("en", 1000) if i % 2 else f"{prose('en', 1000)[:4500]} {prose('fr', 4000)}", "en" if i % 2 else "fr") for i in range(80)]
    got = {r["doc_id"]: r["lang_pred"] for r in language_id.identify(spark.createDataFrame(rows, "doc_id bigint, text string, lang string")).collect()}
    assert all(got[i] == k for i, _, k in rows)


def test_tree_weighting_equals_the_recursion(docs):
    """Scores against a plain dictionary version of the same mixture."""
    from math import lgamma, log, log10, log2

    depth = 2
    low = lambda t: bytes(c + 32 if 65 <= c <= 90 else c for c in (t or "").encode())
    texts = [(i, low(t)) for i, t, _, _ in ROWS if len(t or "") < 100]
    counts: dict = {}
    held = lambda i: i is not None and zlib.crc32(str(i).encode()) % 7 == 2

    def steps(text):
        data = bytes(depth) + text + b"\0"
        for p in range(depth, len(data)):
            for j in range(8):
                yield data[p - depth : p], (1 << j) | (data[p] >> (8 - j)), data[p] >> (7 - j) & 1

    for i, t in texts:
        if not held(i):
            for c, node, bit in steps(t):
                for d in range(depth + 1):
                    counts.setdefault((c[depth - d :], node), [0, 0])[bit] += 1

    def log_kt(n):
        return (lgamma(n[0] + 0.5) + lgamma(n[1] + 0.5) - lgamma(sum(n) + 1) - 2 * lgamma(0.5)) / log(2)

    children: dict = {}
    for c, node in counts:
        if c:
            children.setdefault((c[1:], node), []).append((c, node))
    memo: dict = {}

    def weighted(key):
        if key not in memo:
            own = log_kt(counts[key])
            if len(key[0]) == depth:
                memo[key] = (own, None)
            else:
                below = sum(weighted(k)[0] for k in children.get(key, []))
                top = max(own, below)
                memo[key] = (top + log2(2 ** (own - top) + 2 ** (below - top)) - 1, own - below)
        return memo[key]

    def p_one(c, node, d):
        key = (c[depth - d :], node)
        n = counts.get(key, [0, 0])
        kt = (n[1] + 0.5) / (sum(n) + 1)
        if d == depth:
            return kt
        ratio = 2.0 ** max(-300, min(300, weighted(key)[1] if key in counts else 0.0))
        return (ratio * kt + p_one(c, node, d + 1)) / (ratio + 1)

    small = docs.where(F.coalesce(F.length("text"), F.lit(0)) < 100)
    got = {r["doc_id"]: r["score"] for r in ctw.score(small, depth).collect()}
    for i, t in texts:
        want = sum(log10(p if bit else 1 - p) for c, node, bit in steps(t) for p in [p_one(c, node, 0)])
        assert got[i] == pytest.approx(want, rel=1e-6)
