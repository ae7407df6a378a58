import hashlib
import random

import pytest
from tracerules.llm import queries

from tests.llm import brute

SF = "/root/testdata/sf0.001"


def docs_of(spark, sf=SF):
    return spark.read.parquet(f"{sf}/documents.parquet")


def pairs(df, id_col="doc_id"):
    return [(r[id_col], r["text"]) for r in df.select(id_col, "text").collect()]


# 1: exact dedup


def test_exact_dedup_edges(spark):
    from tracerules.llm.exact_dedup import exact_duplicates, unique_documents

    docs = brute.edge_docs(spark)
    got = {r["doc_id"]: r for r in exact_duplicates(docs).collect()}
    assert got[1]["keep_id"] == got[2]["keep_id"] == 2 and got[1]["group_size"] == 2
    assert got[1]["text_sha256"] == hashlib.sha256(b"").hexdigest()
    assert not got[3]["kept"] and got[4]["kept"] and got[4]["group_size"] == 3
    assert got[5]["kept"] and got[6]["kept"] and got[None]["kept"]
    kept = unique_documents(docs)
    assert kept.columns == docs.columns
    assert sorted(str(r["doc_id"]) for r in kept.collect()) == sorted(map(str, [2, 4, 5, 6, None, 7, 8, 9]))
    assert exact_duplicates(docs.limit(0)).count() == 0


def test_digest_index_goes_on(spark, tmp_path):
    from tracerules.llm.exact_dedup import DigestIndex

    rows = lambda *r: spark.createDataFrame(list(r), "doc_id long, text string")
    at = f"file://{tmp_path}/index"
    one = DigestIndex(spark, at, 4)
    assert {(r["doc_id"], r["kept"]) for r in one.ingest(rows((1, "a"), (2, "b"), (3, "a"))).collect()} == {(1, False), (2, True), (3, True)}
    one.close()
    two = DigestIndex(spark, at, 4)
    assert {(r["doc_id"], r["keep_id"], r["kept"]) for r in two.ingest(rows((9, "a"), (10, "c"))).collect()} == {(9, 3, False), (10, 10, True)}
    assert two.rows().count() == 3
    # Two files in every bucket.
    for lo in (100, 200):
        two.ingest(rows(*[(i, f"t{i}") for i in range(lo, lo + 60)])).count()
    plan = lambda: two.unseen(rows((1, "a")).selectExpr("text as text_sha256"))._jdf.queryExecution().executedPlan().toString()
    before = plan()
    assert "SortMergeJoin" in before and before.count("Exchange") == 1
    two.compact()
    assert two.rows().count() == 123
    after = plan()
    # One exchange and one sort are left, those of the new rows.
    assert after.count("Exchange") == 1 and after.count("Sort [") == before.count("Sort [") - 1
    assert {(r["doc_id"], r["keep_id"], r["kept"]) for r in two.ingest(rows((12, "d"), (11, "c"))).collect()} == {(11, 10, False), (12, 12, True)}
    two.close()
    three = DigestIndex(spark, at, 4)
    assert three.generation == 1 and three.rows().count() == 124
    three.close()


def test_exact_dedup_of_a_crowd_and_of_clashing_names(spark):
    from tracerules.llm.exact_dedup import exact_duplicates, unique_documents

    texts = ["crowd"] * 900 + [f"t{i}" for i in range(2100)] + ["pair", "pair"]
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string").repartition(6)
    got = {r["doc_id"]: (r["keep_id"], r["group_size"], r["kept"]) for r in exact_duplicates(docs).collect()}
    assert len(got) == len(texts) and got[0] == (899, 900, False) and got[899] == (899, 900, True) and got[3000] == (3001, 2, False) and got[900] == (900, 1, True)
    named = spark.createDataFrame([(1, "a", "x", 1, "p"), (2, "a", "y", 2, "q"), (3, "b", "z", 3, "r")], "doc_id long, text string, __id string, __own int, row string")
    assert sorted(tuple(r) for r in unique_documents(named).collect()) == [(2, "a", "y", 2, "q"), (3, "b", "z", 3, "r")]
    own = spark.createDataFrame([(1, "a", True, 5)], "`my id` long, `a.text` string, kept boolean, text_sha256 int")
    assert unique_documents(own, "my id", "a.text").collect()[0] == (1, "a", True, 5)


# 2: token store


@pytest.fixture(scope="session")
def library():
    from tokenizers import Tokenizer
    from tracerules.llm.tokens import default_tokenizer_path

    return Tokenizer.from_file(default_tokenizer_path())


def test_pieces_equal_the_library(library):
    import pyarrow as pa
    from tracerules.llm.tokens import default_tokenizer_path, encoded

    rng = random.Random(4)
    alphabet = [*"ab1 2'  \n\t.!,sdmtrvelé \u0085²Ⅷ٣\r", "'s", "'re", "'ll ", " '", "\n\n ", "中", "\U0001f600", "<|endoftext|>"]
    texts = ["".join(rng.choice(alphabet[: rng.choice([20, 30, 40])]) for _ in range(rng.randint(0, 40))) for _ in range(4000)]
    texts += [*map(chr, range(1, 0x3000))]
    texts += ["a<|endoftext|>b", "<|endoftext|>", "x" * 15, "x" * 16, " " + "y" * 15, "z" * 40 + " " + "z" * 40, "7" * 8, "é" * 8, "\0", "\0\0"]
    got = {t.first + i: t.of(i)[:-1].tolist() for t in encoded(pa.array(texts), default_tokenizer_path()) for i in range(t.size)}
    assert [i for i, e in enumerate(library.encode_batch(texts, add_special_tokens=False)) if got[i] != e.ids] == []


def test_piece_table_finds_what_it_holds():
    import numpy as np
    from tracerules.llm.tokens import PieceTable

    rng = np.random.default_rng(3)
    keys = np.unique(rng.integers(0, 1 << 63, (3000, 2)).astype(np.uint64) & np.uint64(0xFF), axis=0)
    table = PieceTable(64)
    for lo in range(0, len(keys), 700):
        part = keys[lo : lo + 700]
        assert (table.find(part[:, 0], part[:, 1]) == -1).all()
        table.add(part[:, 0], part[:, 1], np.arange(lo, lo + len(part), dtype=np.int32))
    assert (table.find(keys[:, 0], keys[:, 1]) == np.arange(len(keys))).all()
    assert (table.find(keys[:, 0], keys[:, 1] + np.uint64(1 << 40)) == -1).all()


def test_encoder_forgets_and_goes_on(library, monkeypatch):
    import pyarrow as pa
    from tracerules.llm import tokens

    monkeypatch.setattr(tokens, "KNOWN_PIECES", 50)
    monkeypatch.setattr(tokens, "TEXT_BYTES", 200)
    monkeypatch.setattr(tokens, "_ENCODERS", {})
    rng = random.Random(5)
    texts = [" ".join("".join(rng.choices("abcdefgh", k=rng.randint(1, 20))) for _ in range(30)) for _ in range(60)]
    got = [t.of(i)[:-1].tolist() for t in tokens.encoded(pa.array(texts), tokens.default_tokenizer_path()) for i in range(t.size)]
    assert got == [library.encode(t, add_special_tokens=False).ids for t in texts]


def test_token_store_query_is_the_library(spark, library):
    import zlib

    import numpy as np

    got = {r["doc_id"]: (r["start"], r["n_tokens"], r["ids_crc32"]) for r in queries.op2_token_store(spark, SF).collect()}
    start, want = 0, {}
    for d, t in sorted(pairs(docs_of(spark))):
        ids = np.array([*library.encode(t or "", add_special_tokens=False).ids, 2], "<u4")
        want[d] = (start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)
    assert got == want


def test_token_store_round_trip(spark, library, tmp_path):
    import zlib

    import numpy as np
    from tracerules.llm.token_store import TokenStore

    docs = brute.edge_docs(spark).where("doc_id is not null").dropDuplicates(["doc_id"])
    docs = docs.unionByName(spark.createDataFrame([(40, "a<|endoftext|>b")], "doc_id long, text string"), allowMissingColumns=True)
    store = TokenStore(spark, f"file://{tmp_path}/store").write(docs)
    start = 0
    got = {r["doc_id"]: r for r in store.read().collect()}
    for d, t in sorted(pairs(docs)):
        ids = [*library.encode(t or "", add_special_tokens=False).ids, 2]
        assert got[d]["ids"] == ids and got[d]["start"] == start and got[d]["n_tokens"] == len(ids)
        assert got[d]["ids_crc32"] == zlib.crc32(np.array(ids, "<u4").tobytes())
        start += len(ids)
    assert store.document(3) == got[3]["ids"] and store.document(77) is None
    assert TokenStore(spark, f"file://{tmp_path}/none").write(docs.limit(0)).read().count() == 0
    with pytest.raises(Exception, match="dictionary"):
        spark.createDataFrame([("0" * 64, bytearray(b"x"))], "hash string, dictionary binary").write.mode("overwrite").parquet(f"file://{tmp_path}/store/dictionary")
        store.read().collect()


# 3: decontamination


def test_contamination_is_brute_force(spark):
    rows = pairs(docs_of(spark))
    items = pairs(spark.read.parquet(f"{SF}/benchmark.parquet"), "item_id")
    want = {r[0]: r for r in brute.contamination(rows, items)}
    got = queries.op3_decontamination(spark, SF).collect()
    assert {r["doc_id"]: (r["doc_id"], r["n_words"], r["n_hit"], r["n_items"], r["items_sha256"], r["contaminated"]) for r in got} == want


def test_contamination_edges_and_parts(spark, monkeypatch):
    from tracerules.llm import decontaminate

    docs = brute.edge_docs(spark).where("doc_id is not null").dropDuplicates(["doc_id"])
    items = spark.createDataFrame([(1, "ONE, two; three-four"), (2, None), (3, ""), (4, "w w w w w"), (12, "one two three four five six seven eight nine ten eleven twelve thirteen FOURTEEN"), (5, "six seven")], "item_id long, text string")
    want = brute.contamination(pairs(docs), [(r["item_id"], r["text"]) for r in items.collect()])
    for most in (8 << 20, 30):
        monkeypatch.setattr(decontaminate, "MAX_PATTERN_BYTES", most)
        got = decontaminate.contamination(docs, items).collect()
        assert sorted((r["doc_id"], r["n_words"], r["n_hit"], len(r["items"]), hashlib.sha256(",".join(r["items"]).encode()).hexdigest(), r["contaminated"]) for r in got) == sorted(want)
        text = dict(pairs(docs))
        span = next(r for r in got if r["doc_id"] == 3)["spans"][0]
        assert text[3][span["start"] : span["end"]].startswith("One two")
        kept = decontaminate.clean_documents(docs, items)
        assert kept.columns == docs.columns
        assert {r["doc_id"] for r in kept.collect()} == {w[0] for w in want if not w[5]}
    assert decontaminate.contamination(docs, items.limit(0)).where("contaminated").count() == 0
    assert decontaminate.contamination(docs.limit(0), items).count() == 0


def test_contamination_judges_rows_alone_in_parts(spark, monkeypatch):
    from tracerules.llm import decontaminate

    bad = "alpha beta gamma delta"
    rows = [(1, bad), (1, "a clean text of the same number"), (None, bad), (None, "nobody's clean text"), (2, f"{bad} zeta eta"), (2, "zeta eta theta"), (3, None), (3, bad), (3, bad)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    items = spark.createDataFrame([(1, "alpha beta"), (2, "gamma delta"), (3, "zeta eta")], "item_id long, text string")
    row = lambda r: (str(r["doc_id"]), r["n_words"], r["n_hit"], r["items"], r["contaminated"])
    one = sorted(map(row, decontaminate.contamination(docs, items).collect()))
    kept = sorted(str(tuple(r)) for r in decontaminate.clean_documents(docs, items).collect())
    assert len(one) == len(rows) and len(kept) == 3
    monkeypatch.setattr(decontaminate, "MAX_PATTERN_BYTES", 10)
    assert sorted(map(row, decontaminate.contamination(docs, items).collect())) == one
    assert sorted(str(tuple(r)) for r in decontaminate.clean_documents(docs, items).collect()) == kept


# 4: sentence spans


def test_spans_are_brute_force(spark):
    from tracerules.llm.sentence_spans import without_repeats

    rows = pairs(docs_of(spark))
    got = without_repeats(docs_of(spark)).collect()
    want = brute.repeats(rows)
    assert {r["doc_id"]: sorted(r["removed"]) for r in got} == want
    assert any(want.values())
    assert {r["doc_id"]: r["n_sentences"] for r in got} == {d: len(brute.sentences(t, 16)) for d, t in rows}
    text = dict(rows)
    for r in got:
        left = [s for k, s in enumerate(brute.sentences(text[r["doc_id"]], 16)) if k not in set(r["removed"])]
        assert r["text"].split() == [w for s in left for w in s]


def test_spans_edges(spark):
    from tracerules.llm.sentence_spans import without_repeats

    got = {r["doc_id"]: r for r in without_repeats(brute.edge_docs(spark)).collect()}
    assert got[1]["text"] == "" and got[3]["removed"] == [] and got[4]["text"] == "" and got[4]["first_ids"] == [3]
    assert got[7]["n_sentences"] == 3751 and len(got[7]["removed"]) > 3700
    assert without_repeats(brute.edge_docs(spark).limit(0)).count() == 0


def test_spans_do_not_depend_on_the_sample(spark, monkeypatch):
    from tracerules.llm import sentence_spans

    docs = docs_of(spark)
    row = lambda r: (r["doc_id"], tuple(r["removed"]), tuple(r["first_ids"]), r["text"])
    none = sorted(map(row, sentence_spans.without_repeats(docs).collect()))
    monkeypatch.setattr(sentence_spans, "SAMPLED", 1)
    monkeypatch.setattr(sentence_spans, "LEAST_SEEN", 2)
    monkeypatch.setattr(sentence_spans, "MOST_COMMON", 40)
    assert len(sentence_spans.common_runs(sentence_spans._rows(docs, "doc_id", "text"), sentence_spans.SpanConfig())) == 40
    assert sorted(map(row, sentence_spans.without_repeats(docs).collect())) == none


def test_spans_common_runs_are_looked_up_not_joined(spark, monkeypatch):
    """Rows without an id come last, whether their runs are shuffled or looked up; no join makes a row a run."""
    from tracerules.llm import sentence_spans

    text = " ".join(f"w{k}" for k in range(60)) + ". "
    only = " ".join(f"v{k}" for k in range(60)) + ". "
    docs = spark.createDataFrame([(3, text + "a"), (1, text + text), (None, "b " + text), (2, None), (None, only), (None, only + only)], "doc_id long, text string")
    row = lambda r: (str(r["doc_id"]), r["text"], r["removed"], r["first_ids"])
    none = sorted(map(row, sentence_spans.without_repeats(docs, sentence_spans.PASSAGES).collect()))
    monkeypatch.setattr(sentence_spans, "SAMPLED", 1)
    monkeypatch.setattr(sentence_spans, "LEAST_SEEN", 2)
    found = sentence_spans.repeated_runs(docs, sentence_spans.PASSAGES, "doc_id", "text")
    assert "Join" not in found._jdf.queryExecution().optimizedPlan().toString()
    got = sorted(map(row, sentence_spans.without_repeats(docs, sentence_spans.PASSAGES).collect()))
    assert got == none and any(r[3] == [1] for r in got)


def test_spans_common_runs_leave_a_task_as_one_row_a_document(spark, monkeypatch):
    """A line that stands in a text 400 times is one row there, and of two texts under one id each has its own."""
    from tracerules.llm import sentence_spans

    line = "A very common line of six words.\n"
    docs = spark.createDataFrame([(3, line * 400), (1, line * 50 + "One."), (3, "Ahead. " + line * 30), (None, line * 20), (None, line * 40), (3, line * 400)], "doc_id long, text string")
    row = lambda r: (str(r["doc_id"]), r["text"], r["removed"], r["first_ids"])
    none = sorted(map(row, sentence_spans.without_repeats(docs.repartition(3), sentence_spans.PASSAGES).collect()))
    monkeypatch.setattr(sentence_spans, "SAMPLED", 1)
    monkeypatch.setattr(sentence_spans, "LEAST_SEEN", 2)
    found = sentence_spans.repeated_runs(docs.coalesce(1), sentence_spans.PASSAGES, "doc_id", "text").where("spans is not null").collect()
    assert len(found) == 5 and all(r["again"] and len(r["spans"]) == len(set(r["spans"])) for r in found)
    assert max(len(r["spans"]) for r in found) > 300 and {(r["doc_id"], *r["first_ids"]) for r in found} == {(1, 1), (3, 1), (None, 1)}
    assert sorted(map(row, sentence_spans.without_repeats(docs.repartition(3), sentence_spans.PASSAGES).collect())) == none


def test_spans_of_rows_that_share_an_id(spark):
    """Places belong to a row, not to an id; null ids come after all others."""
    from tracerules.llm.sentence_spans import without_repeats

    passage = " ".join(f"The {k} sentence has some words of its own." for k in range(6))
    other = " ".join(f"Quite another text {k} stands here alone." for k in range(6))
    twice = f"{other.replace('Quite', 'Surely')} {other.replace('Quite', 'Surely')}"
    rows = [(1, passage), (2, f"A short start. {passage}"), (2, "Only a word."), (2, f"Second row. {passage} And an end."), (2, f"Second row. {passage} And an end."), (None, f"Nobody. {passage}"), (None, twice), (5, f"{other} Five."), (5, other)]
    got = sorted((str(r["doc_id"]), r["text"].strip(), tuple(r["first_ids"])) for r in without_repeats(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    once = other.replace("Quite", "Surely")
    assert got == sorted([("1", passage, ()), ("2", "A short start.", (1,)), ("2", "Only a word.", ()), ("2", "Second row. And an end.", (1,)), ("2", "Second row. And an end.", (1,)), ("None", "Nobody.", (1,)), ("None", once, (None,)), ("5", f"{other} Five.", ()), ("5", other, ())])


def test_spans_grow_over_short_lines(spark):
    from tracerules.llm.sentence_spans import PASSAGES, without_repeats

    menu = "\n".join(f"item{k} price{k}" if k % 3 else f"head{k}" for k in range(30))
    verse = "\n".join(f"a{k} b{k} c{k}." for k in range(5))
    bits = "Ay!! Be!! Ce!! De!! Ef!! Ge!! Ha!! Ik!! Jo!! Ka!! El!!"
    last = "one1 two2 three3 four4.\nfive5 six6 seven7 eight8.\nnine9 ten10 eleven11 twelve12.\nz."
    rows = []
    for d, lead in ((1, "Some words stand here first.\n"), (2, "Others lead the second text, and more of them.\n")):
        rows += [(10 * k + d, f"{lead}{t}\nend of {d}.") for k, t in enumerate((menu, verse, bits, last))]
    got = {r["doc_id"]: r["text"] for r in without_repeats(spark.createDataFrame(rows, "doc_id long, text string"), PASSAGES).collect()}
    for k in (0, 1, 3):
        assert got[10 * k + 1] == dict(rows)[10 * k + 1]
        assert got[10 * k + 2] == "Others lead the second text, and more of them.\nend of 2."
    # Eleven words are no passage.
    assert got[22] == dict(rows)[22]


def test_spans_find_a_passage_at_any_offset(spark):
    from tracerules.llm.sentence_spans import PASSAGES, without_repeats

    rng = random.Random(4)
    prose = lambda n: " ".join("".join(rng.choices("abcdefghijklmnop", k=6)) for _ in range(n))
    passages = [prose(50), prose(60), f"{prose(28)}. {prose(27)}.", prose(300), f"{prose(7)}. {prose(15)}. {prose(9)}, {prose(9)}! {prose(15)}"]
    rows, place = [], {}
    for k, passage in enumerate(passages):
        for j, (before, after) in enumerate(((5, 9), (9, 4), (0, 0), (1, 40), (16, 3), (31, 0), (200, 77))):
            rows.append((100 * k + j, f"{prose(before)} {passage} {prose(after)}"))
            place[100 * k + j] = (before, len(passage.split()), after)
    got = {r["doc_id"]: r for r in without_repeats(spark.createDataFrame(rows, "doc_id long, text string"), PASSAGES).collect()}
    for d, text in rows:
        before, held, after = place[d]
        words, left = text.split(), got[d]["text"].split()
        if d % 100 == 0:
            assert left == words
            continue
        assert got[d]["first_ids"][0] == d // 100 * 100
        # What goes lies within the passage, all but the edges of it.
        gone = len(words) - len(left)
        assert left[:before] == words[:before] and left[len(left) - after :] == words[len(words) - after :]
        assert held - 31 <= gone <= held


def test_spans_share_a_run_over_46_words():
    import numpy as np
    import pyarrow as pa

    from tracerules.llm.sentence_spans import PASSAGES, runs
    from tracerules.llm.words import chunks

    rng = random.Random(5)
    word = lambda: rng.choice("abcdefgh") * rng.randint(1, 3) + rng.choice(["", "", "", "", "", ".", ",", "\n"]) * (rng.random() < 0.4)
    for _ in range(300):
        shared = " ".join(word() for _ in range(46))
        texts = [" ".join([*(word() for _ in range(rng.randint(0, 20))), shared, *(word() for _ in range(rng.randint(0, 20)))]) for _ in range(2)]
        chunk = next(chunks(pa.array(texts)))
        doc, _, _, hashes = runs(chunk, PASSAGES)
        assert np.intersect1d(hashes[doc == 0], hashes[doc == 1]).size


# 5: URL rules


def test_url_rules_are_brute_force(spark, monkeypatch):
    from tracerules.llm import url_rules

    rng = random.Random(8)
    host = lambda: ".".join(rng.choice(["a", "b", "com", "a-b", "ab"]) for _ in range(rng.randint(1, 4)))
    path = lambda: "/" + "/".join(rng.choice(["x", "y", "xy", ""]) for _ in range(rng.randint(0, 3)))
    urls = [(i, f"{rng.choice(['http', 'HTTPS', ''])}{rng.choice(['://', '://', ':/'])}{host().upper() if rng.random() < 0.2 else host()}{rng.choice(['', path()])}{rng.choice(['', '?q=/x', '#/y'])}") for i in range(3000)] + [(-1, None), (-2, ""), (-3, "://"), (-4, "http://"), (-1, None)]
    rules = list({r.name: r for r in (url_rules.UrlRule.parse(rng.choice(["allow", "block"]), host() + path()) for _ in range(200))}.values())
    pages = spark.createDataFrame([(*u, "k", 1) for u in urls], "page_id long, url string, key string, rule int")

    def judged(u):
        h, p = "", ""
        if u and "://" in u:
            rest = u.split("://", 1)[1]
            n = min([rest.find(c) for c in "/?#" if c in rest], default=len(rest))
            h = "".join(c.lower() if "A" <= c <= "Z" else c for c in rest[:n])
            p = rest[n:]
            p = p[: min([p.find(c) for c in "?#" if c in p], default=len(p))]
        fit = [r for r in rules if (h == r.host or h.endswith("." + r.host)) and p.startswith(r.path)]
        best = max(fit, key=lambda r: (len(r.name), len(r.host)), default=None)
        return h, p, best and best.name, best.verdict if best else "allow"

    for most in (64 << 20, 100):
        monkeypatch.setattr(url_rules, "MAX_RULE_BYTES", most)
        got = url_rules.judge_urls(pages, rules).collect()
        assert sorted((r["page_id"], r["host"], r["path"], str(r["rule"]), r["verdict"]) for r in got) == sorted((i, *judged(u)[:2], str(judged(u)[2]), judged(u)[3]) for i, u in urls)
    assert url_rules.judge_urls(pages.limit(0), rules).count() == 0
    assert {r["verdict"] for r in url_rules.judge_urls(pages, []).collect()} == {"allow"}


# 6, 7, 9: classifiers


def test_toxicity_chain_on_held_out_rows(spark):
    from tracerules.llm import toxicity

    sf = "/root/testdata/sf0.1"
    docs, labels = docs_of(spark, sf), spark.read.parquet(f"{sf}/labels.parquet")
    model = toxicity.fit(docs, toxicity.chain_labels(labels.where("doc_id % 4 <> 0")))
    got = toxicity.score(docs, model).join(labels.where("doc_id % 4 = 0").withColumnRenamed("toxic", "is_toxic"), "doc_id").select("toxic", "is_toxic").collect()
    hit = sum(r["toxic"] and r["is_toxic"] == 1 for r in got)
    # A few labelled rows hold no telling word at all (a line repeated over the whole text).
    assert hit >= 0.88 * sum(r["is_toxic"] for r in got)
    assert sum(r["toxic"] and r["is_toxic"] == 0 for r in got) <= 0.01 * len(got)


def test_toxicity_edges(spark):
    from tracerules.llm import toxicity

    docs = brute.edge_docs(spark)
    labels = spark.createDataFrame([(3, 1, 0), (4, None, 1), (5, 0, 1), (None, 0, 0), (3, 1, 0)], "doc_id long, low_quality int, toxic int")
    for known in (labels, labels.limit(0)):
        model = toxicity.fit(docs, known)
        got = toxicity.score(docs, model)
        assert got.count() == len(brute.EDGE)
        assert got.where("n_words = 0 and toxic").count() == 0
        assert toxicity.clean_documents(docs, model).columns == docs.columns
    assert toxicity.score(docs.limit(0), model).count() == 0


def test_language_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.01"
    got = queries.op7_language_id(spark, sf).join(docs_of(spark, sf), "doc_id").where("held_out").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in got) >= 0.97 * len(got)
    assert all(0 <= r["score"] <= 1 for r in got)


def test_language_edges(spark):
    from tracerules.llm import language

    docs = brute.edge_docs(spark)
    got = {r["doc_id"]: r for r in language.predict(docs, language.fit(docs)).collect()}
    assert got[1]["lang_pred"] == got[2]["lang_pred"] == got[9]["lang_pred"] == "und" and got[1]["score"] == 0
    assert got[5]["lang_pred"] in ("en", "fr", "de", "zz")
    assert {r["lang_pred"] for r in language.predict(docs, language.fit(docs.limit(0))).collect()} == {"und"}
    assert language.predict(docs.limit(0), language.fit(docs)).count() == 0


def test_quality_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.1"
    got = queries.op9_quality_discriminant(spark, sf).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").where("held_out").collect()
    good, bad = [r["score"] for r in got if r["quality"] == 1], [r["score"] for r in got if r["quality"] == 0]
    auc = sum((g > b) + 0.5 * (g == b) for g in good for b in bad) / (len(good) * len(bad))
    assert auc >= 0.9
    assert all(r["predicted"] == int(r["score"] >= 0.7) for r in got)


def test_quality_edges(spark):
    from tracerules.llm import quality

    docs = brute.edge_docs(spark)
    labels = spark.createDataFrame([(1, 0), (3, 1), (4, 1), (7, 0), (8, None), (None, 1)], "doc_id long, quality int")
    for known in (labels, labels.where("quality = 1"), labels.limit(0)):
        scores = [r["score"] for r in quality.score(docs, quality.fit(docs, known)).collect()]
        assert len(scores) == len(brute.EDGE) and all(0 <= s <= 1 for s in scores)
    assert set(scores) == {0.5}
    assert quality.score(docs.limit(0), quality.fit(docs, labels)).count() == 0


# Plain versions of the three models, from the same arrays


def test_chain_is_wired_out_of_fold():
    """Category by category: probabilities of rows come from models that haven't seen their fold."""
    import numpy as np
    from tracerules.llm.linear import logistic, sigmoid
    from tracerules.llm.toxicity import ChainConfig, fit_rows
    from tracerules.llm.words import mix

    rng = np.random.default_rng(3)
    config = ChainConfig(categories=("one", "two"), vocabulary=30, z=2.0, folds=3, steps=60)
    names = mix(np.arange(1, 41, dtype=np.uint64))
    has = rng.random((240, 40)) < 0.25
    one = has[:, 0] | has[:, 1]
    y = np.stack([one, one & has[:, 2]], axis=1).astype(float)
    doc, word = np.nonzero(has)
    model = fit_rows(names[word], doc, y, config)
    v = list(model.vocabulary)
    x = np.zeros((240, len(v)), np.float32)
    for d, w in zip(doc, word):
        if names[w] in v:
            x[d, v.index(names[w])] = 1
    mark = np.array([np.sum(mix(names[np.flatnonzero(row)]), dtype=np.uint64) for row in has])
    order = np.lexsort((mark, *y.T))
    x, y, mark, has = x[order], y[order], mark[order], has[order]
    fold = (mix(mark + np.uint64(config.seed)) % np.uint64(3)).astype(int)
    first = logistic(x, y[:, 0], config.l2, config.steps)
    assert model.weights[0] == pytest.approx(first, abs=1e-6)
    unseen = np.zeros((240, 1), np.float32)
    for f in range(3):
        w = logistic(x[fold != f], y[fold != f, 0], config.l2, config.steps)
        unseen[fold == f, 0] = sigmoid(x[fold == f] @ w[:-1] + w[-1])
    second = logistic(np.hstack([x, unseen]), y[:, 1], config.l2, config.steps)
    assert model.weights[1] == pytest.approx(second, abs=1e-6)
    # Scoring feeds the first model's own probability on.
    d, w = np.nonzero(x)
    p = model.probabilities(d, w, 240)
    p0 = sigmoid(x @ first[:-1] + first[-1])
    assert p[:, 0] == pytest.approx(p0, abs=1e-5)
    assert p[:, 1] == pytest.approx(sigmoid(np.hstack([x, p0[:, None]]) @ second[:-1] + second[-1]), abs=1e-5)


def test_languages_are_voted_for_by_pairs(spark):
    """Family by the larger margin, then one vote a pair, from margins made text by text."""
    import numpy as np
    import pyarrow as pa
    from tracerules.llm import language
    from tracerules.llm.words import chunks

    model = language.fit(docs_of(spark))
    texts = [t for _, t in pairs(docs_of(spark)) if t][:60]
    chunk = next(chunks(pa.array(texts), 1 << 30))
    codes, words, cut = language._chunk_words(chunk)
    langs, _ = model.predict(codes, words, cut)
    names = list(model.families)
    for i in range(len(texts)):
        own = [words[c] for c in codes[cut[i] : cut[i + 1]]]
        if not own:
            continue
        feature, first = language.word_ngrams(own, model.config)
        x = np.bincount(feature, minlength=1 << model.config.bits) * (model.config.scale / len(feature))
        margin = lambda w: float(x @ w[:-1] + w[-1])
        family = names[int(np.argmax([margin(w) for w in model.family_weights]))]
        votes = {lang: [0, 0.0] for lang in model.families[family]}
        for (f, a, b), w in zip(model.pairs, model.pair_weights):
            if f == family:
                m = margin(w)
                for lang, s in ((a, m), (b, -m)):
                    votes[lang][0] += s > 0
                    votes[lang][1] += s
        assert langs[i] == max(model.families[family], key=lambda lang: (votes[lang][0], votes[lang][1]))


def test_rare_languages_are_learned(spark):
    from tracerules.llm import language

    rows = [(i, f"the plain words of one tongue {i}", "en") for i in range(600)] + [(900 + i, f"qwxz vqqj zzxw kjqx {i}", "q") for i in range(4)]
    rows += [(5, "the text that comes again", "en")] * 200
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = language.fit(docs, language.LanguageConfig(sample=60))
    assert sorted(x for own in model.families.values() for x in own) == ["en", "q"]
    got = {r["doc_id"]: r["lang_pred"] for r in language.predict(docs, model).collect()}
    assert got[901] == "q" and got[7] == "en"


def test_quality_is_the_difference_of_log_densities():
    import numpy as np
    from tracerules.llm.quality import QualityConfig, fit_arrays

    rng = np.random.default_rng(5)
    low, high = rng.normal(0, 1, (90, 4)) @ rng.normal(0, 1, (4, 4)), rng.normal(0.7, 1.5, (140, 4))
    x, y = np.vstack([low, high]), np.repeat([0, 1], [90, 140])
    config = QualityConfig()
    got = fit_arrays(x, y, config).scores(x)
    z = (x - x.mean(axis=0)) / x.std(axis=0)
    within = [np.cov(z[y == k].T, bias=True) for k in (0, 1)]
    pooled = (90 * within[0] + 140 * within[1]) / 230
    logs = []
    for k, n in ((0, 90), (1, 140)):
        cov = (1 - config.to_pooled) * within[k] + config.to_pooled * pooled
        cov = (1 - config.to_mean) * cov + config.to_mean * np.trace(cov) / 4 * np.eye(4)
        gap = z - z[y == k].mean(axis=0)
        far = np.einsum("ij,jk,ik->i", gap, np.linalg.inv(cov), gap)
        logs.append(np.log(n / 230) - 0.5 * np.log(np.linalg.det(cov)) - 0.5 * far)
    assert got == pytest.approx(1 / (1 + np.exp(logs[0] - logs[1])), abs=1e-9)


def test_labelled_rows_that_repeat_an_id_teach_once(spark):
    from tracerules.llm.linear import taught

    docs = spark.createDataFrame([(1, "b")] * 50 + [(1, "a"), (2, "c"), (3, "d")], "doc_id long, text string")
    chosen = spark.createDataFrame([(1, 1), (2, 0)], "__id long, label int")
    rows = sorted(tuple(r) for r in taught(docs, chosen, "doc_id", "text").collect())
    assert [r[:2] for r in rows] == [(1, 1), (2, 0)] and rows[0][2] in "ab" and rows[1][2] == "c"


# 8: packing


def check_packing(rows, docs, library, capacity=1024):
    import zlib

    import numpy as np

    where = {}
    for r in rows:
        where.setdefault(r["sequence_id"], []).append(r)
    for parts in where.values():
        at = 0
        for r in sorted(parts, key=lambda r: r["offset"]):
            assert r["offset"] == at
            at += r["length"]
        assert at <= capacity
    by_doc = {}
    for r in rows:
        by_doc.setdefault(r["doc_id"], []).append(r)
    for d, t in docs:
        ids = np.array([*library.encode(t or "", add_special_tokens=False).ids, 2], "<u4")
        own = sorted(by_doc[d], key=lambda r: r["piece"])
        assert [r["start"] for r in own] == [sum(x["length"] for x in own[:k]) for k in range(len(own))]
        assert sum(r["length"] for r in own) == len(ids) and all(r["length"] == capacity for r in own[1:])
        assert all(r["ids_crc32"] == zlib.crc32(ids[r["start"] : r["start"] + r["length"]].tobytes()) for r in own)
    return len(where)


def test_packing(spark, library):
    from tracerules.llm.packing import best_fit

    rows = queries.op8_genetic_packing(spark, SF).collect()
    used = check_packing(rows, pairs(docs_of(spark)), library)
    lengths = [r["length"] for r in rows]
    assert -(-sum(lengths) // 1024) <= used <= len(best_fit(sorted(lengths, reverse=True), 1024))


def test_packing_edges(spark, library):
    from tracerules.llm.packing import PackConfig, packed

    docs = brute.edge_docs(spark).where("doc_id is not null").dropDuplicates(["doc_id"])
    rows = packed(docs, PackConfig(block_pieces=5, islands=3)).collect()
    check_packing(rows, pairs(docs), library)
    assert packed(brute.edge_docs(spark)).count() > len(brute.EDGE)
    assert packed(docs.limit(0)).count() == 0
    # Rows without an id, rows that share one, and equal rows are all packed.
    rows = [(None, "a b"), (None, "c"), (3, "a b"), (3, "c d e"), (3, "c d e")]
    got = packed(spark.createDataFrame(rows, "doc_id long, text string"), PackConfig(block_pieces=2)).collect()
    assert sorted((str(r["doc_id"]), r["length"]) for r in got) == [("3", 3), ("3", 4), ("3", 4), ("None", 2), ("None", 3)]
    assert len({(r["sequence_id"], r["offset"]) for r in got}) == 5


def test_packing_over_blocks_is_no_worse_than_within(spark):
    """Part-filled bins of many blocks are packed once more."""
    from tracerules.llm.packing import PackConfig, packed

    rng = random.Random(8)
    docs = spark.createDataFrame([(i, "a " * rng.randint(1, 1500)) for i in range(400)], "doc_id long, text string")
    used = {}
    for n in (0, 1, 2):
        rows = packed(docs, PackConfig(block_pieces=16, regroupings=n)).collect()
        assert sorted((r["doc_id"], r["piece"]) for r in rows) == sorted({(r["doc_id"], r["piece"]) for r in rows})
        used[n] = len({r["sequence_id"] for r in rows})
    assert used[2] <= used[1] < used[0]


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_evolution_beats_best_fit_on_triplets(seed):
    """Three lengths fill each bin exactly in the best packing; best-fit decreasing is far from it."""
    from tracerules.llm.packing import PackConfig, best_fit, evolved, exact_fit

    rng, lengths = random.Random(seed), []
    for _ in range(300):
        a = rng.randint(380, 490)
        b = rng.randint(250, (1000 - a) // 2)
        lengths += [a, b, 1000 - a - b]
    config = PackConfig(capacity=1000)
    plain = best_fit(sorted(lengths, reverse=True), 1000)
    islands = [evolved(lengths, [], config, s) for s in range(2)]
    best = min((evolved(lengths, [*one, other[0]], config, 7)[0] for one, other in (islands, islands[::-1])), key=len)
    assert len(best) <= 0.88 * len(plain) and len(best) < len(exact_fit(lengths, 1000))
    # Neither first form is a must: from best-fit alone crossover and exchange gain too.
    assert len(evolved(lengths, [plain, plain], PackConfig(capacity=1000, generations=30), 5)[0]) <= 0.97 * len(plain)


def test_genetic_steps_keep_every_length():
    from collections import Counter

    from tracerules.llm.packing import PackConfig, best_fit, crossed, evolved, mutated, restricted

    rng = random.Random(1)
    lengths = [rng.randint(1, 1024) for _ in range(300)]
    a, b = best_fit(sorted(lengths, reverse=True), 1024), best_fit(lengths, 1024)
    for child in (crossed(a, b, 1024, rng), crossed(b, a, 1024, rng), mutated(b, 1024, rng)):
        assert Counter(n for x in child for n in x) == Counter(lengths) and all(sum(x) <= 1024 for x in child)
    some = rng.sample(lengths, 100)
    assert Counter(n for x in restricted(b, some, 1024, rng) for n in x) == Counter(some)
    for core in (16, 400):
        people = evolved(lengths, [], PackConfig(generations=6, core_bins=core), 3)
        assert len(people[0]) <= len(a)
        assert all(Counter(n for x in p for n in x) == Counter(lengths) and all(sum(x) <= 1024 for x in p) for p in people)


# 10: near duplicates


def test_near_duplicates_are_brute_force(spark):
    rows = pairs(docs_of(spark, "/root/testdata/sf0.01"))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in queries.op10_minhash_near_dedup(spark, "/root/testdata/sf0.01").collect()}
    assert got == brute.near(rows, 3, 85, 100)


def test_near_duplicates_of_rows_that_share_an_id(spark):
    from tracerules.llm.near_dedup import NearConfig, deduplicated, near_duplicates

    base = [f"w{k}" for k in range(60)]
    text = lambda *at: " ".join("x" if k in at else w for k, w in enumerate(base))
    far = lambda c: " ".join(f"{c}{k}" for k in range(40))
    # Id 2 has a near copy of id 1's text and a text of its own, which id 9 nearly repeats; some rows have no id.
    rows = [(1, text()), (2, text(30)), (2, far("f")), (9, far("f") + " more"), (None, text(5)), (None, far("g")), (None, far("g") + " end"), (None, far("h")), (2, far("f")), (7, None), (8, ""), (None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    config = NearConfig(shingle=3, num=70, den=100)
    got = sorted((str(r["doc_id"]), r["n_shingles"], str(r["component_id"]), r["kept"]) for r in near_duplicates(docs, config).collect())
    want = [("1", 58, "1", True), ("2", 58, "1", False), ("2", 38, "2", True), ("2", 38, "2", True), ("9", 39, "2", False), ("None", 58, "1", False)]
    want += [("None", 38, "None", True), ("None", 39, "None", True), ("None", 38, "None", True), ("7", 0, "7", True), ("8", 0, "8", True), ("None", 0, "None", True)]
    assert got == sorted(want)
    left = sorted((str(r["doc_id"]), str(r["text"])) for r in deduplicated(docs, config).collect())
    assert left == sorted([("1", text()), ("2", far("f")), ("None", far("g")), ("None", far("g") + " end"), ("None", far("h")), ("7", "None"), ("8", ""), ("None", "None")])


def test_near_duplicates_in_large_groups(spark, monkeypatch):
    """Chains and crowds of near copies, so that lists stay open and blocks meet."""
    from tracerules.llm import near_dedup

    monkeypatch.setattr(near_dedup, "BLOCK", 16)
    rng = random.Random(6)
    rows, i = [], 0
    for _ in range(3):
        base = [f"w{rng.randrange(5000)}" for _ in range(120)]
        for _ in range(70):
            copy = list(base)
            for _ in range(rng.choice([1, 2, 3, 4, 6, 8])):
                copy[rng.randrange(len(copy))] = f"v{rng.randrange(9)}"
            rows.append((i, " ".join(copy)))
            i += 1
    config = near_dedup.NearConfig(shingle=3, num=85, den=100)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dedup.near_duplicates(docs, config).collect()}
    assert got == brute.near(rows, 3, 85, 100)


def test_open_lists_decide_on_whole_hashes(spark):
    """Shingle hashes that are equal modulo 2^31 - 1 stay apart."""
    from tracerules.llm.near_dedup import NearConfig, _open_links
    from tracerules.sources.scratch import Scratch

    config, prime = NearConfig(num=80, den=100), 2**31 - 1
    low = [*range(1, 41)]
    common = low + [x + prime for x in low]
    cases = [(common + [*range(1000, 1010)], common + [*range(2000, 2010)], True), (low, [x + 3 * prime for x in low], False)]
    for a, b, linked in cases:
        frame = lambda rows, schema: spark.createDataFrame(rows, schema)
        lists = frame([(1, 0), (2, 0)], "rep long, token long")
        labels = frame([(1, 1, 0), (2, 2, 0)], "rep long, component long, central long")
        prefixes = frame([(1, [0]), (2, [0])], "rep long, prefix array<long>")
        signatures = frame([(k, [*range(config.coordinates)]) for k in (1, 2)], "rep long, signature array<long>")
        sets = frame([(1, sorted(a)), (2, sorted(b))], "rep long, shingles array<long>")
        got = _open_links(lists, labels, prefixes, signatures, sets, Scratch(spark, "near"), config).collect()
        assert [tuple(r) for r in got] == [(1, 2)] * linked


def test_near_duplicate_edges(spark):
    from tracerules.llm.near_dedup import NearConfig, deduplicated, near_duplicates

    docs = brute.edge_docs(spark)
    got = {r["doc_id"]: r for r in near_duplicates(docs, NearConfig(3, 85, 100)).collect()}
    assert got[1]["n_shingles"] == 0 and got[1]["kept"] and got[2]["kept"] and got[9]["n_shingles"] == 0
    assert got[4]["component_id"] == 3 and got[6]["component_id"] == 5 and got[None]["kept"]
    kept = deduplicated(docs)
    assert kept.columns == docs.columns and sorted(str(r["doc_id"]) for r in kept.collect()) == sorted(map(str, [1, 2, 3, 5, None, 7, 8, 9]))
    assert near_duplicates(docs.limit(0)).count() == 0


# pipeline


def test_pipeline_is_brute_force_by_stages(spark, library):
    import corpus_pipeline

    docs = docs_of(spark)
    at = dict(corpus_pipeline.STAGES)
    clean = at["toxicity"](spark, docs, SF)
    assert clean.columns == docs.columns
    known = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    left = pairs(clean)
    stays = {d for d, _ in left}
    toxic, fine = ([d for d, y in known.items() if y == k] for k in (1, 0))
    # 87 labelled rows teach little; accuracy is held to account on sf0.1 above.
    assert sum(d in stays for d in toxic) <= 0.5 * len(toxic) and sum(d in stays for d in fine) >= 0.95 * len(fine)
    last = {t or "": max(x for x, y in left if (y or "") == (t or "")) for _, t in left}
    once = at["exact_dedup"](spark, clean, SF)
    assert sorted(d for d, _ in pairs(once)) == sorted(last.values())
    groups = brute.near(pairs(once), 5, 80, 100)
    apart = at["near_dedup"](spark, once, SF)
    assert sorted(d for d, _ in pairs(apart)) == sorted({c for _, c in groups.values()})
    bad = {r[0] for r in brute.contamination(pairs(apart), pairs(spark.read.parquet(f"{SF}/benchmark.parquet"), "item_id")) if r[5]}
    good = at["decontamination"](spark, apart, SF)
    assert {d for d, _ in pairs(good)} == {d for d, _ in pairs(apart)} - bad and good.columns == docs.columns
    check_packing(at["packing"](spark, good, SF).collect(), pairs(good), library)
    assert {r["doc_id"] for r in corpus_pipeline.run(spark, SF).select("doc_id").collect()} == {d for d, _ in pairs(good)}


def test_pipeline_stages_take_odd_rows(spark):
    import corpus_pipeline

    for docs in (brute.edge_docs(spark), brute.edge_docs(spark).limit(0)):
        for name, stage in corpus_pipeline.STAGES:
            out = stage(spark, docs, SF)
            assert name == "packing" or out.columns == docs.columns
            out.count()
