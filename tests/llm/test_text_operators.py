"""Text operators against brute force on small fixtures with nulls, empty and long texts, ties, repeats and clashing columns."""

import hashlib
import os
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from pdftree.llm import jaccard_join, license_scan, line_dedup, packing, pii, source_mixing, token_rollup, toxicity
from pdftree.llm.queries import tokenizer_file

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint, node string, sig string, part string"
LINE = "a line that is long enough to count as one"


def fixture():
    r = np.random.default_rng(1)
    words = [f"w{i}" for i in range(300)]
    base = " ".join(r.choice(words, 120))
    texts = [None, "", " \n\t ", "one two", "One TWO", base, base, base.replace("w", "W"), base + " tail", "x " * 4000, f"{LINE}\nfoo\n{LINE}", f"  {LINE.upper()} \nbar", f"{LINE}\t\nbaz", "É" + LINE, "mit license and Apache  License, text"]
    for i in range(25):
        t = base.split()
        t[i * 3] = f"new{i}"
        if i % 2:
            t[i] = f"other{i}"
        texts.append(" ".join(t))
    texts += [" ".join(r.choice(words, 40)) for _ in range(20)]
    rows = [(i, t, "en" if i % 3 else None, f"s{i % 4}" if i % 5 else None, len(t or ""), "n", "s", "p") for i, t in enumerate(texts)]
    return rows + [(7, base.replace("w", "W"), "en", "s1", 1, "n", "s", "p"), (None, "lonely text of a row without id here", "en", "s1", 1, "n", "s", "p")]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(fixture(), DOCS).repartition(3).persist()


def shingles(text):
    w = re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode().lower())
    return {tuple(w)} if 0 < len(w) < 5 else {tuple(w[i : i + 5]) for i in range(len(w) - 4)}


def brute_components(rows):
    sets, up = [shingles(r[1]) for r in rows], list(range(len(rows)))

    def find(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * both >= 80 * len(sets[i] | sets[j]):
                up[find(i)] = find(j)
    least = {}
    for i, r in enumerate(rows):
        if r[0] is not None:
            least[find(i)] = min(least.get(find(i), r[0]), r[0])
    return sorted((str(r[0]), len(sets[i]), str(least.get(find(i), r[0]))) for i, r in enumerate(rows))


def test_jaccard_components(docs):
    got = sorted((str(r.doc_id), r.n_shingles, str(r.component_id)) for r in jaccard_join.jaccard_components(docs).collect())
    assert got == brute_components(fixture())


def family():
    """One text and near copies of it at many distances, in two sizes; some are near each other only."""
    r = np.random.default_rng(5)
    words = [f"v{i}" for i in range(5000)]
    base, rows = list(r.choice(words, 150)), []
    for i in range(70):
        t = list(base if i % 3 else base + list(r.choice(words, 15)))
        for at in r.choice(len(t), int(r.integers(0, 9)), replace=False):
            t[at] = f"own{i}" if i % 2 else f"shared{i % 7}"
        rows.append((i, " ".join(t)))
    far = list(base)
    for k in range(0, 150, 15):
        far[k] = f"far{k}"
    for i in range(70, 90):
        t = list(far)
        t[int(r.integers(150))] = f"own{i}"
        rows.append((i, " ".join(t)))
    return rows


@pytest.mark.parametrize("most_paired", [1, 8])
def test_family_of_near_copies_by_any_way(spark, most_paired):
    """Pairs inside a family are found by groups as well as by differences from anchors."""
    docs = spark.createDataFrame(family(), "doc_id bigint, text string").repartition(4)
    got = sorted((str(r.doc_id), r.n_shingles, str(r.component_id)) for r in jaccard_join.jaccard_components(docs, most_paired=most_paired).collect())
    want = brute_components(family())
    assert got == want and len({w[2] for w in want}) > 3


def test_pairs_survive_without_families_and_anchors(spark, monkeypatch):
    """Differences alone find every link: nothing is merged before."""
    docs = spark.createDataFrame(family(), "doc_id bigint, text string")
    join = jaccard_join.JaccardJoin
    none = lambda self, *_: self.docs.sparkSession.createDataFrame([], "a bigint, b bigint")
    monkeypatch.setattr(join, "_families", lambda self, nodes: (none(self), self.docs.sparkSession.createDataFrame([], "node bigint, root bigint")))
    got = sorted((str(r.doc_id), r.n_shingles, str(r.component_id)) for r in join(docs, most_paired=1).run().collect())
    assert got == brute_components(family())


def test_first_of_each_keeps_columns(docs):
    kept = jaccard_join.first_of_each(docs)
    assert kept.columns == docs.columns
    ids = {r.doc_id for r in kept.select("doc_id").collect()}
    assert 5 in ids and 6 not in ids and 8 not in ids and None in ids


def test_line_dedup(docs):
    rows = fixture()
    key = lambda line: re.sub(r"[A-Z]", lambda m: m[0].lower(), line.strip(" \t\n\x0b\x0c\r"))
    held = {}
    for r in rows:
        for line in (r[1] or "").split("\n"):
            held.setdefault(key(line), set()).add(-(2**63) if r[0] is None else r[0])
    want = []
    for r in rows:
        i = -(2**63) if r[0] is None else r[0]
        lines = (r[1] or "").split("\n")
        stay = [x for x in lines if len(key(x)) < 20 or len(held[key(x)]) < 3 or max(held[key(x)]) == i]
        want.append((str(r[0]), len(lines), len(lines) - len(stay), hashlib.sha256("\n".join(stay).encode()).hexdigest()))
    got = [(str(r.doc_id), r.n_lines, r.n_dropped, r.kept_sha256) for r in line_dedup.line_dedup_query(docs).collect()]
    assert sorted(got) == sorted(want) and sum(w[2] for w in want) > 0
    cleaned = line_dedup.clean_documents(docs)
    assert cleaned.columns == docs.columns and cleaned.count() == len(rows) and cleaned.filter("text is null").count() == 1


def test_common_lines_are_streamed_over_sorted_ranges(spark):
    """A line of all documents is salted; runs are read from the range exchange, with no exchange by hash behind it."""
    common = "the very same line in every document of all"
    rows = [(i, "\n".join([common, f"a line of its own, number {i}", common, f"a line that {i // 3} and its like share"])) for i in range(90)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    lines = line_dedup.materialise(line_dedup.occurrences(df, "doc_id", "text", 20), "lines")
    runs = line_dedup._runs(lines, 8)
    assert "hashpartitioning" not in runs._jdf.queryExecution().executedPlan().toString()
    hot = runs.groupBy("h1").agg(F.count("*").alias("n"), F.countDistinct("salt").alias("s")).orderBy(F.desc("n")).first()
    assert hot.n == 180 and hot.s > 2
    got = {r.doc_id: (r.n_lines, r.n_dropped) for r in line_dedup.line_dedup_query(df).collect()}
    assert got == {i: (4, 0 if i == 89 else 2 if i % 3 == 2 else 3) for i in range(90)}
    first = line_dedup.drop_bitmaps(df).filter("doc = 0").first()
    assert [(r.first, r.last) for r in first["drop"]] == [(0, 0), (2, 3)]


def test_packing_round_trip(docs):
    tok = packing.BytePairTokenizer(tokenizer_file())
    want = {}
    for r in fixture():
        ids = np.append(np.array(tok.slow.encode(r[1] or "", add_special_tokens=False).ids, np.uint32), np.uint32(0))
        want.setdefault(r[0], []).append(ids)
    rows = packing.pack(docs, tokenizer_file(), length=64).collect()
    by_seq, covered = {}, {}
    for r in rows:
        assert any(len(w) == r.doc_tokens and zlib.crc32(w[r.start : r.start + r.length].astype("<u4").tobytes()) == r.ids_crc32 for w in want[r.doc_id])
        by_seq.setdefault(r.sequence_id, []).append((r.offset, r.length))
        covered[r.doc_id] = covered.get(r.doc_id, 0) + r.length
    assert covered == {k: sum(map(len, v)) for k, v in want.items()}
    for parts in by_seq.values():
        at = 0
        for off, n in sorted(parts):
            assert off == at
            at += n
        assert at & (at - 1) == 0 and at <= 64  # full or a power of two: no padding


def test_packing_balances_cost():
    sizes = list(np.random.default_rng(0).integers(1, 700, 400))
    pieces = packing.assign(sizes, 1024, 1.0, 1 / 1024)
    cost = np.bincount([p[3] for p in pieces], [p[2] + p[2] ** 2 / 1024 for p in pieces])
    full = np.bincount([p[3] for p in pieces], [p[2] for p in pieces]) == 1024
    in_order = [sum(x + x * x / 1024 for x in sizes[i : i + 3]) for i in range(0, 399, 3)]
    assert np.std(cost[full]) < np.std(in_order)


def test_special_token_text_matches_the_tokenizer():
    tok = packing.BytePairTokenizer(tokenizer_file())
    for t in ("a <|endoftext|> b", "plain text 123 é ñ\n\n  x", "", "\u0085    x"):
        assert tok.ids(t).tolist() == tok.slow.encode(t, add_special_tokens=False).ids


def test_toxicity_learns_hidden_positives(spark):
    r = np.random.default_rng(4)
    words, bad = [f"word{i}" for i in range(200)], ["vermin", "filthy", "wretch"]
    rows, labels = [], []
    for i in range(1500):
        toxic = i % 8 == 0
        t = list(r.choice(words, 30)) + (list(r.choice(bad, 2)) if toxic else [])
        rows.append((i, " ".join(t) if i % 97 else None, "x"))
        if i % 2 == 0:
            labels.append((i, int(toxic)))
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, score string")
    got = toxicity.toxicity_query(docs, spark.createDataFrame(labels, "doc_id bigint, toxic int")).collect()
    assert len(got) == 1500 and all(0 <= x.score <= 1 and x.predicted == int(x.score >= 0.5) for x in got)
    assert all(x.held_out == (zlib.crc32(str(x.doc_id).encode()) % 5 == 0) for x in got)
    full = [x for x in got if x.doc_id % 97]
    assert np.mean([x.predicted == int(x.doc_id % 8 == 0) for x in full]) > 0.97
    kept = toxicity.reject_toxic(docs, spark.createDataFrame(labels, "doc_id bigint, toxic int"))
    assert kept.columns == docs.columns and kept.filter("doc_id % 97 = 0").count() == 16
    none = toxicity.toxicity_query(docs, spark.createDataFrame([], "doc_id bigint, toxic int"))
    assert none.agg(F.max("predicted")).first()[0] == 0


def test_licenses(docs, spark):
    texts = [r[1] for r in fixture()] + ["the General Public  License", "general public licensed", "Licensed under CC BY-NC 4.0.", "permission is hereby granted free of charge to any person obtaining a copy"]
    rows = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id bigint, text string")
    got = {r.doc_id: r for r in license_scan.license_query(rows).collect()}
    phrases = {("mit", "license"): "mit", ("apache", "license"): "apache", ("general", "public", "license"): "gpl"}
    for i, t in enumerate(texts):
        low = re.sub(r"[A-Z]", lambda m: m[0].lower(), t or "")
        w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)
        at = [(k, v) for p, v in phrases.items() for k in range(len(w)) if tuple(w[k : k + len(p)]) == p]
        r = got[i]
        assert (r.n_words, r.n_base, r.base_labels) == (len(w), len(at), ",".join(sorted({v for _, v in at})))
        assert (r.first_word, r.last_word) == (min((k for k, _ in at), default=None), max((k for k, _ in at), default=None))
        assert set(filter(None, r.base_labels.split(","))) <= set(filter(None, r.labels.split(",")))
    n = len(texts)
    assert got[n - 2].labels == "cc-by-nc" and 0 < got[n - 1].score < 0.6 and got[n - 1].labels == ""


def test_personal_data(spark):
    texts = ["mail a.b@c.example.com, or x@y", "at 10.0.0.256 and 10.20.30.40.50", "card 4111 1111 1111 1111 ok", "call +1 (555) 555-0100 now", None, "", "@@ a@b.c@d.e", "1" * 5000, "x+y@z" * 300, "+" * 50 + "12"]
    rows = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id bigint, text string")
    got = {r.doc_id: r for r in pii.find_personal_data(rows).collect()}
    assert (got[0].n_email, got[1].n_ip, got[2].n_card, got[3].n_phone) == (1, 1, 1, 1)
    assert got[4].spans == "" and got[5].base_sha256 == hashlib.sha256(b"").hexdigest()
    for i, t in enumerate(texts):
        want = [(m.start(), m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t or "")]
        assert pii.emails(t or "") == want, i


def test_span_field_learns_new_forms():
    r = np.random.default_rng(2)
    ex = []
    for _ in range(60):
        d = "".join(map(str, r.integers(0, 10, 10)))
        t = f" +1 ({d[:3]}) {d[3:6]}-{d[6:]} "
        ex += [(t, [(1, 3, len(t) - 1)]), *pii.rewritten(t, [(1, 3, len(t) - 1)]), (f" {d} ", [])]
    field = pii.SegmentField().fit(ex)
    assert field.best(" (212) 555-0199 ", 0, 16) == [(1, 3, 15)]
    assert field.best(" 8675309123 ", 0, 12) == []


def test_span_field_sees_whole_numbers():
    """No number is cut, wherever it lies in a long row of numbers or after a long stretch without white space."""
    w = np.zeros((len(pii.KINDS), pii.N_FEATURES))
    w[3, [36, 37]] = 5.0
    field = pii.SegmentField(w)
    row = " ".join(f"555-123-{i:04d}" for i in range(900))
    texts = [(row, [(m.start(), m.end()) for m in re.finditer("[0-9-]+", row)]), ("x" * 500 + "(212)555-0100", [(500, 513)]), ("call " + "ab," * 5000 + "212-555-0100,end", [(15005, 15017)])]
    for text, want in texts:
        assert [(s, e) for a, b in pii.runs(text) for s, _, e in field.best(text, a, b)] == want
    assert list(pii.runs(f"a {row}\tb 1 c d  e")) == [(0, 2 + len(row)), (3 + len(row), 8 + len(row))]
    assert list(pii.runs("see a [at] b.com  or 1 x 2 y z")) == [(4, 16), (18, 28)]


@pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.01"), reason="no test tables")
def test_added_spans_have_precision_and_recall(spark):
    """Forms that no base pattern knows, in texts and with numbers the field has never seen, among numbers that are none."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    field = pii.fit(docs.select("doc_id", "text"))
    r = np.random.default_rng(11)
    n = lambda k: "".join(map(str, r.integers(0, 10, k)))
    texts, want = [], []
    for i in range(120):
        d, name = n(10), "".join(r.choice(list("abcdefghij"), 6))
        stem = "4" + n(14)
        card = next(stem + x for x in "0123456789" if pii.luhn(stem + x))
        wrong = card[:-1] + str((int(card[-1]) + 5) % 10)
        form, kind = [
            (f"({d[:3]}) {d[3:6]}-{d[6:]}", 3), (f"{d[:3]}-{d[3:6]}-{d[6:]}", 3), (f"{d[:3]}.{d[3:6]}.{d[6:]}", 3), (f"{name} [at] {name}.org", 0), (f"{name}(at){name}.net", 0),
            (".".join(card[j : j + 4] for j in range(0, 16, 4)), 2), (f"{n(4)}-{n(2)}-{n(2)}", None), (n(12), None), (f"{n(2)}.{n(3)}", None), (".".join(wrong[j : j + 4] for j in range(0, 16, 4)), None),
        ][i % 10]
        before, after = ("we wrote to ", " on that day") if i % 2 else ("Contact: ", ".\nThe end")
        texts.append(before + form + after)
        want.append([] if kind is None else [(len(before), kind, len(before) + len(form))])
    got = [[x for s, e in pii.runs(t) for x in field.best(t, s, e)] for t in texts]
    hits, found, planted = sum(x in w for g, w in zip(got, want, strict=True) for x in g), sum(map(len, got)), sum(map(len, want))
    assert hits / planted >= 0.9 and hits / found >= 0.9, (hits, found, planted, [(t, g, w) for t, g, w in zip(texts, got, want, strict=True) if g != w][:12])


def test_personal_data_base_digest(spark):
    """Counts and digest of the base spans against the patterns themselves, kinds alone and mixed."""
    r = np.random.default_rng(8)
    bits = ["a.b@c.example.com", "x@y", "10.0.0.1", "999.1.1.1", "1.2.3.4.5.6.7.8", "4111 1111 1111 1111", "4111-1111-1111-1112", "+1 (555) 555-0100", "+49 30 1234", "word", "12", "@", ".", "é"]
    texts = ["".join(f"{b}{s}" for b, s in zip(r.choice(bits, 8), r.choice([" ", ", ", "", "\n"], 8))) for _ in range(300)]
    got = {x.doc_id: x for x in pii.find_personal_data(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string"), pii.SegmentField()).collect()}
    for i, t in enumerate(texts):
        spans = [(m.start(), 0, m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
        spans += [(m.start(), 1, m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(p) <= 255 for p in m[0].split("."))]
        digits = lambda m: re.sub("[^0-9]", "", m[0])
        spans += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t) if 14 <= len(digits(m)) <= 19 and pii.luhn(digits(m))]
        spans += [(m.start(), 3, m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 10 <= len(digits(m)) <= 15]
        say = ",".join(f"{pii.KINDS[k]}:{s}:{e}" for s, k, e in sorted(spans))
        n = [sum(k == j for _, k, _ in spans) for j in range(4)]
        assert ([got[i].n_email, got[i].n_ip, got[i].n_card, got[i].n_phone], got[i].base_sha256, got[i].spans) == (n, hashlib.sha256(say.encode()).hexdigest(), say), t


def test_rollups(spark, docs, tmp_path):
    r = token_rollup.Rollup(spark, str(tmp_path / "rollup"))
    counted = token_rollup.counted(docs, "words-1")
    assert r.totals().count() == 0
    assert r.commit("b1", token_rollup.signed(counted, 1)) and not r.commit("b1", token_rollup.signed(counted, 1))
    total = lambda: r.totals().agg(F.sum("docs"), F.sum("tokens")).first()
    words = sum(len(re.findall(r"[^\x20\x09-\x0D]+", x[1] or "")) for x in fixture())
    assert tuple(total()) == (len(fixture()), words)
    gone, changed = counted.filter("doc_id = 5"), counted.filter("doc_id = 6")
    r.commit("b2", token_rollup.signed(gone, -1).union(token_rollup.differences(changed, changed.withColumn("tokens", F.lit(7).cast("long")))))
    assert tuple(total()) == (len(fixture()) - 1, words - 120 - 120 + 7)
    before = sorted(map(str, r.totals().collect()))
    r.compact()
    assert sorted(map(str, r.totals().collect())) == before and not r.commit("b1", token_rollup.signed(counted, 1))
    r.commit("b3", token_rollup.differences(counted, counted))
    assert sorted(map(str, r.totals().collect())) == before
    r.compact()  # folds b3, deletes b1 and b2
    assert r.pending() == [] and not r.commit("b2", token_rollup.signed(counted, 1)) and sorted(map(str, r.totals().collect())) == before


def test_batch_committed_during_compaction_counts_once(spark, docs, tmp_path, monkeypatch):
    r = token_rollup.Rollup(spark, str(tmp_path / "rollup"))
    one = token_rollup.signed(token_rollup.counted(docs, "words-1"), 1)
    r.commit("b1", one)
    sums = token_rollup.Rollup._sums

    def late(self, names, snapshot):
        if names == ["b1"] and "b2" not in self.pending():
            r.commit("b2", one)
        return sums(self, names, snapshot)

    monkeypatch.setattr(token_rollup.Rollup, "_sums", late)
    r.compact()
    assert r.pending() == ["b2"] and r.totals().agg(F.sum("docs")).first()[0] == 2 * len(fixture())


def test_rollup_of_all_documents_equals_a_fresh_count(spark, docs, tmp_path):
    """Loads, a doubled half, deletes, revisions and foldings leave the counts of the tokenizer itself; no document, no totals."""
    slow = packing.BytePairTokenizer(tokenizer_file()).slow
    want = {}
    for _, text, lang, source, *_ in fixture():
        for version, n in (("bpe", len(slow.encode(text or "", add_special_tokens=False).ids)), ("words-1", len(re.findall(r"[^\x20\x09-\x0D]+", text or "")))):
            t = want.setdefault((source, lang, version), [0, 0, 0])
            want[source, lang, version] = [t[0] + 1, t[1] + n, t[2] + len(text or "")]
    tokenizers = {"bpe": tokenizer_file(), "words-1": None}
    got = token_rollup.rollup_of(docs, str(tmp_path / "all"), tokenizers).collect()
    assert {(r.source, r.lang, r.tokenizer_version): [r.docs, r.tokens, r.chars] for r in got} == want
    assert token_rollup.rollup_of(docs.limit(0), str(tmp_path / "none"), tokenizers).count() == 0


def test_mixing_meets_targets(docs):
    """The dimension raked last is met exactly; the others nearly, since few documents leave many cells empty."""
    out = source_mixing.mixed(docs, rate=0.5)
    for dim, temper, near in (("_topic", 0.9, 1e-6), ("_lang", 0.8, 0.1), ("_source", 0.7, 0.1)):
        cells = out.groupBy(dim).agg(F.sum(F.col("_tokens") * F.col("_ratio")).alias("x"), F.sum("_tokens").alias("own")).filter("own > 0").collect()
        total = sum(c.own for c in cells)
        norm = sum((c.own / total) ** temper for c in cells)
        assert [c.x / total for c in cells] == pytest.approx([0.5 * (c.own / total) ** temper / norm for c in cells], rel=near)
    assert out.count() == len(fixture()) and source_mixing.sample_mixed(docs).columns == docs.columns


def test_sample_meets_targets(spark):
    """A hot source is cut to its tempered share and the small ones are lifted by copies, so all tokens are there again."""
    rows = [(i, "a b c d", "en", "hot" if i % 3 == 0 else f"s{i % 67}", 7) for i in range(6000)]
    got = source_mixing.sample_mixed(spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint"), rate=1.0).groupBy("source").count().collect()
    total, hot = sum(r["count"] for r in got), next(r["count"] for r in got if r.source == "hot")
    own = [sum(r[3] == s for r in rows) / 6000 for s in {r[3] for r in rows}]
    assert hot / total == pytest.approx((1 / 3) ** 0.7 / sum(x**0.7 for x in own), abs=0.012)
    assert total == pytest.approx(6000, rel=0.03)


def test_sample_meets_stated_weights(spark):
    """Weights given by key are met by the sampled tokens; keys left out go; columns named like working columns stay as they are."""
    rows = [(i, "a b c d e" if i % 2 else "a b c", "en" if i % 5 else "fr", f"s{i % 4}", 7, f"mine{i}", i) for i in range(8000)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint, _source string, _tokens int")
    targets = {"source": {"s0": 6, "s1": 3, "s2": 1}, "lang": {"en": 1, "fr": 1}}
    got = source_mixing.sample_mixed(docs, rate=1.5, targets=targets)
    assert got.columns == docs.columns and got.filter("_source <> concat('mine', doc_id) or _tokens <> doc_id").count() == 0
    words = F.size(F.split("text", " "))
    total = got.agg(F.sum(words)).first()[0]
    assert total == pytest.approx(1.5 * sum(len(r[1].split()) for r in rows), rel=0.03)
    for dim, want in (("source", {"s0": 0.6, "s1": 0.3, "s2": 0.1}), ("lang", {"en": 0.5, "fr": 0.5})):
        assert {r[0]: r.n / total for r in got.groupBy(dim).agg(F.sum(words).alias("n")).collect()} == pytest.approx(want, abs=0.02)


def test_raking_until_residual(spark):
    """Sources that nearly fix the language need more than the 20 rounds of the query."""
    counts = {("a", "x"): 700, ("a", "y"): 14, ("b", "x"): 6, ("b", "y"): 280}
    rows = [(0, "w " * n, lang, source, n) for (source, lang), n in counts.items()]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint")
    out = source_mixing.mixed(docs, rate=1.0, topic=F.lit("t"), residual=1e-6)
    for dim, temper in (("_source", 0.7), ("_lang", 0.8)):
        cells = out.groupBy(dim).agg(F.sum(F.col("_tokens") * F.col("_ratio")).alias("x"), F.sum("_tokens").alias("own")).collect()
        norm = sum((c.own / 1000) ** temper for c in cells)
        assert [c.x / 1000 for c in cells] == pytest.approx([(c.own / 1000) ** temper / norm for c in cells], rel=2e-6)


def test_empty_tables(spark):
    none = spark.createDataFrame([], DOCS)
    labels = spark.createDataFrame([], "doc_id bigint, toxic int")
    for df in (jaccard_join.jaccard_components(none), line_dedup.line_dedup_query(none), packing.pack(none, tokenizer_file()), toxicity.toxicity_query(none, labels), license_scan.license_query(none), pii.find_personal_data(none), source_mixing.mixing_query(none)):
        assert df.count() == 0


def test_mixing_targets_add_to_the_plan_once(spark, docs):
    """Targets of three dimensions read the cells a fixed number of times each, not those before them again."""
    cells = spark.createDataFrame([("a", "x", "t", 3.0), ("b", "x", "u", 1.0)], "_source string, _lang string, _topic string, own double")
    out = source_mixing._with_targets(cells, {"source": 0.7, "lang": 0.8, "topic": 0.9}, {})
    assert out._jdf.queryExecution().optimizedPlan().toString().count("Aggregate") <= 20
    for d in ("source", "lang", "topic"):
        assert out.groupBy(f"_{d}").agg(F.first(f"target_{d}").alias("t")).agg(F.sum("t")).first()[0] == pytest.approx(4.0)
