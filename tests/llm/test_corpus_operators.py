"""Operators that compare documents, against brute force, and on odd rows."""

import re
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest
from spanvalue.llm import jaccard, lines, mixing, pii, registry


def oracle(sql, **frames):
    con = duckdb.connect()
    for name, frame in frames.items():
        con.register(name, frame.toPandas())
    return sorted(map(repr, con.sql(sql).fetchall()))


def got(frame):
    return sorted(repr(tuple(r)) for r in frame.collect())


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


def words_of(text):
    return re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if c.isascii() else c for c in text or ""))


def brute_roots(rows, size, num, den):
    """Shingle sets, and for each row the number of its component and of its links."""
    sets = []
    for i, t in rows:
        w = words_of(t)
        sets.append((i, {tuple(w[k : k + size]) for k in range(len(w) - size + 1)} if len(w) >= size else ({tuple(w)} if w else set())))
    up = list(range(len(sets)))

    def root(x):
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    posting, links = defaultdict(list), [0] * len(sets)
    for k, (_, s) in enumerate(sets):
        for g in s:
            posting[g].append(k)
    for k, (_, s) in enumerate(sets):
        for j, both in Counter(j for g in s for j in posting[g] if j < k).items():
            if den * both >= num * (len(s) + len(sets[j][1]) - both):
                up[root(k)] = root(j)
                links[k] += 1
                links[j] += 1
    return [s for _, s in sets], [root(k) for k in range(len(sets))], links


def brute_components(rows, size, num, den):
    sets, roots, links = brute_roots(rows, size, num, den)
    top = {}
    for (i, _), g in zip(rows, roots, strict=True):
        if i is not None:
            top[g] = min(i, top.get(g, i))
    return sorted(repr((i, len(s), top.get(g, i) if s else i, n)) for (i, _), s, g, n in zip(rows, sets, roots, links, strict=True))


def brute_keep_one(rows, size, num, den):
    """The rows that stay: of each component the least id (null last)."""
    sets, roots, _ = brute_roots(rows, size, num, den)
    best = {}
    for k, ((i, _), s, g) in enumerate(zip(rows, sets, roots, strict=True)):
        if s and (g not in best or (i is None, i or 0) < (rows[best[g]][0] is None, rows[best[g]][0] or 0)):
            best[g] = k
    return [r for k, (r, s, g) in enumerate(zip(rows, sets, roots, strict=True)) if not s or best[g] == k]


@pytest.mark.parametrize(("size", "threshold"), [(3, (9, 10)), (5, (8, 10)), (1, (5, 10))])
def test_jaccard_components(docs, size, threshold):
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    assert got(jaccard.similar_components(docs, size=size, threshold=threshold)) == brute_components(rows, size, *threshold)


def near_copies():
    """A chain of texts that drift apart, exact copies, a hot phrase, and odd rows."""
    r = np.random.default_rng(5)
    word = lambda: "w" + str(r.integers(0, 4000))
    rows, base = [], [word() for _ in range(60)]
    for i in range(150):
        rows.append((i + 10, " ".join(base)))
        if i % 3 == 0:
            base = list(base)
            base[int(r.integers(0, 60))] = word()
    rows += [(1000 + i, "the same words in many copies of one text") for i in range(60)]
    rows += [(2000 + i, "a very common phrase " * 3 + " ".join(word() for _ in range(int(r.integers(1, 40))))) for i in range(120)]
    rows += [(3000, None), (3001, ""), (3002, " \n "), (3003, "one"), (3004, "ONE"), (3005, "one two"), (3006, "é É x"), (3007, "É é x"), (None, "the same words in many copies of one text"), (None, "alone here now"), (3010, "x y z"), (3010, "x y z")]
    return rows


@pytest.mark.parametrize(("size", "threshold"), [(3, (9, 10)), (3, (7, 10)), (5, (8, 10))])
def test_jaccard_on_hard_groups(spark, monkeypatch, size, threshold):
    monkeypatch.setattr(jaccard, "BLOCK", 16)
    monkeypatch.setattr(jaccard, "SLICE_BYTES", 3000)
    rows = near_copies()
    frame = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    assert got(jaccard.similar_components(frame, size=size, threshold=threshold)) == brute_components(rows, size, *threshold)


def test_jaccard_keeps_one(spark):
    rows = near_copies()
    frame = spark.createDataFrame([(i, t, i) for i, t in rows], "doc_id long, text string, n long")
    kept = jaccard.keep_one(frame, size=3, threshold=(9, 10))
    assert kept.columns == frame.columns
    assert got(kept) == sorted(repr((i, t, i)) for i, t in brute_keep_one(rows, 3, 9, 10))


def test_jaccard_on_text_ids_and_empty_tables(spark):
    rows = near_copies()
    frame = spark.createDataFrame([(None if i is None else f"d{i}", t) for i, t in rows], "doc_id string, text string")
    want = sorted(repr((None if i is None else f"d{i}", t)) for i, t in brute_keep_one([(None if i is None else f"d{i}", t) for i, t in rows], 3, 9, 10))
    kept = sorted(repr(tuple(r)) for r in jaccard.keep_one(frame, size=3, threshold=(9, 10)).collect())
    assert len(kept) == len(want)
    none = frame.limit(0)
    assert jaccard.keep_one(none).count() == 0 and jaccard.similar_components(none).count() == 0


def test_rows_that_share_an_id_are_rows_of_their_own(spark):
    rows = [(1, "a b c d e"), (1, "v w x y z"), (2, "v w x y z"), (3, "a b c d e"), (None, "v w x y z"), (None, "q r s t u"), (None, "q r s t u")]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    assert got(jaccard.similar_components(frame)) == sorted(map(repr, [(1, 3, 1, 1), (1, 3, 1, 2), (2, 3, 1, 2), (3, 3, 1, 1), (None, 3, 1, 2), (None, 3, None, 1), (None, 3, None, 1)]))
    assert got(jaccard.keep_one(frame)) == sorted(map(repr, [(1, "a b c d e"), (1, "v w x y z"), (None, "q r s t u")]))


def test_links_of_a_group_are_counted_without_a_row_a_pair(spark, monkeypatch):
    base, tested = [f"w{k}" for k in range(100)], []
    rows = [(i, " ".join([*base[:50], f"x{i}", *base[51:]])) for i in range(120)]
    whole = jaccard._verified
    monkeypatch.setattr(jaccard, "_verified", lambda pairs, *rest: (tested.append(pairs.count()), whole(pairs, *rest))[1])
    found = jaccard.similar_components(spark.createDataFrame(rows, "doc_id long, text string"), threshold=(9, 10))
    assert got(found) == brute_components(rows, 3, 9, 10) and {r.n_links for r in found.collect()} == {119}
    assert sum(tested) < 4 * len(rows)  # 7,140 pairs link


def test_all_links(spark):
    rows = [(i, t) for i, t in near_copies() if i is not None and i < 60]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    members, all_links = jaccard.classes(frame, size=3, threshold=(8, 10), contract=False)
    least = {r.c: r.i for r in members.groupBy("c").agg(jaccard.F.min("id").alias("i")).collect()}
    sets = {}
    for i, t in rows:
        w = words_of(t)
        sets.setdefault(frozenset(zip(w, w[1:], w[2:])), i)
    ids = sorted(sets.items(), key=lambda x: x[1])
    want = {(i, j) for a, (s, i) in enumerate(ids) for t, j in ids[a + 1 :] if 10 * len(s & t) >= 8 * len(s | t)}
    assert {tuple(sorted((least[r.a], least[r.b]))) for r in all_links.collect()} == want


def test_shingles_do_not_cross_texts():
    texts = [b"a b", b" c d e", b"", b"a b c d e", b"x"]
    raw, ends = np.frombuffer(b"".join(texts), np.uint8), np.cumsum([len(t) for t in texts])
    hashes, begins = jaccard.shingle_sets(raw, ends, 3)
    assert np.diff(begins).tolist() == [1, 1, 0, 3, 1] and len(set(hashes.tolist())) == 5
    assert hashes[begins[1]] in hashes[begins[3] : begins[4]]


def test_line_dedup(spark, docs):
    assert got(lines.report(docs)) == oracle(lines.ORACLE, documents=docs)
    rows = [
        (1, "a\nb\nc\nd\ne"), (2, "x\na\nb\nc\nd\n\ne\ny"), (3, "b\nc"), (4, None), (5, ""), (6, " a \n\n b\nz"), (7, "long " * 60), (8, "q\n" + "long " * 60 + "\nr"),
        (9, "s\nt\ns\nt\ns\nt"), (10, "a"), (11, "first\nall rights are reserved\nsecond"), (12, "third\nall rights are reserved\nfourth"), (13, "one two three four\none two three four\nYes."), (14, "Yes.\none two three four\nYes.\nfifth"),
    ]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    assert got(lines.report(frame)) == oracle(lines.ORACLE, documents=frame)
    odd = spark.createDataFrame([*rows, (None, "a\nb\nc\nd\ne"), (2, "x\na\nb\nc\nd\n\ne\ny")], "doc_id long, text string").selectExpr("*", "doc_id as start", "'k' as n_lines")
    made = lines.dedup_lines(odd)
    assert made.columns == ["doc_id", "text", "start", "n_lines", "n_lines_", "n_deleted"]
    done = {(r.doc_id, r.text, r.n_deleted) for r in made.collect()}
    assert (None, "a\nb\nc\nd\ne", 0) in done and (2, "x\n\ny", 5) in done and (4, None, 0) in done and (8, "q\nr", 1) in done and (12, "third\nfourth", 1) in done
    assert (13, "one two three four\nYes.", 1) in done and (14, "Yes.\nYes.\nfifth", 1) in done
    assert lines.report(frame.limit(0)).count() == 0


def test_line_matches_extend_beyond_their_fingerprint(spark):
    """Short lines beside a match go with it; alone, their copies stay."""
    run = "Head.\nOne.\nthis line has more than enough words\nTwo.\nTail."
    frame = spark.createDataFrame([(1, "intro to the first\n" + run), (2, "another opening words here\n" + run + "\nlast words of the second"), (3, "Head.\nsomething quite different comes now\nTail.")], "doc_id long, text string")
    done = {r.doc_id: r.text for r in lines.dedup_lines(frame).collect()}
    assert done[2] == "another opening words here\nlast words of the second" and done[3].count("\n") == 2
    found = lines.matches(lines.places(frame, "doc_id", "text")).collect()
    anchors = {r.at for r in lines.places(frame, "doc_id", "text").filter("id = 2").collect()}
    assert {x for r in found for x in range(r.low, r.high + 1)} - anchors, "lines that are no fingerprints are reached by extension only"


def test_line_winnowing_guarantee(spark):
    """A run of whole lines with WINDOW words or more that stands in an earlier text is always deleted."""
    r = np.random.default_rng(8)
    rows, runs = [], []
    for i in range(60):
        own = [" ".join(f"u{i}x{k}y{j}" for j in range(int(r.integers(1, 4)))) for k in range(12)]
        if i >= 30:
            run = runs[i - 30]
            own[5:5] = run
        else:
            run = [" ".join(f"r{i}x{k}y{j}" for j in range(int(r.integers(1, 3)))) for k in range(8)]
            runs.append(run)
            own[3:3] = run
        rows.append((i, "\n".join(own)))
    done = {x.doc_id: x.text.split("\n") for x in lines.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert all(len(done[i]) == 20 for i in range(30)) and all(len(done[i]) == 12 for i in range(30, 60))


def test_mixing(spark, docs):
    assert got(mixing.report(docs, mixing.DEFAULT)) == oracle(mixing.ORACLE, documents=docs)
    rows = [(i, "w " * (i % 7), "en" if i % 3 else "de", f"src{i % 4}") for i in range(200)] + [(None, None, None, None), (5, "w " * 5, "en", "src1"), (5, "w " * 5, "en", "src1")]
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").selectExpr("*", "1 as copies", "'x' as domain")
    for share in ((1, 4), (1, 1), (7, 2), (0, 1)):
        m = mixing.Mixture(mixing.DEFAULT.weights, share, 2, 3)
        taken = mixing.select(frame, m)
        assert taken.columns == frame.columns
        total, used = sum(i % 7 for i in range(200)) + 10, sum(len((r.text or "").split()) for r in taken.collect())
        assert used <= total * share[0] / share[1] and (used >= 0.8 * min(2, share[0] / share[1]) * total)
        assert taken.count() == sum(r.copies for r in mixing.report(frame.drop("copies", "domain"), m).collect())
    assert mixing.report(docs.limit(0), mixing.DEFAULT).count() == 0


def test_shortages_go_to_siblings_first(spark):
    rows = [("d", "en", "src0", 100), ("d", "en", "src1", 10), ("d", "de", "src0", 1000), ("e", "en", "src0", 1000)]
    narrow = spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "id long, domain string, lang string, source string, n_tokens long")
    m = mixing.Mixture({}, (400, 2110), 1, 1)
    given = {(r.domain, r.lang, r.source): r.given for r in mixing.shares(narrow, m).collect()}
    assert given == {("d", "en", "src0"): 90, ("d", "en", "src1"): 10, ("d", "de", "src0"): 100, ("e", "en", "src0"): 200}


def test_personal_data(spark, docs):
    texts = [r.text for r in docs.collect()] + ["mail a.b+c@x-y.co.uk, 1.2.3.4 256.1.1.1 10.0.0.1.5 4111 1111 1111 1111 4111-1111-1111-1112 +1 (212) 555-0100 +12", "", "@ @@ 1@2", "00000000000000000000001.2.3.4"]
    for t in texts:
        want = [(*m.span(), "email") for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
        want += [(*m.span(), "ip") for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(p) <= 255 for p in m[0].split("."))]
        want += [(*m.span(), "card") for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t) if 12 <= len(d := re.sub("[^0-9]", "", m[0])) <= 19 and pii.luhn(d)]
        want += [(*m.span(), "phone") for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 9 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
        assert pii.base_spans(t) == sorted(want, key=lambda s: (s[0], pii.KINDS.index(s[2])))
    assert pii.luhn("4111111111111111") and not pii.luhn("4111111111111112")
    rows = spark.createDataFrame([(1, None, "x"), (2, "call (521) 555-2373 now", "x"), (None, "write to john.doe (at) mail.example.com now", "x"), (3, "word " * 20000 + "1", "x")], "doc_id long, text string, spans string")
    found = {r.doc_id: r.spans for r in pii.scan(rows).collect()}
    assert found == {1: "", 2: "crf_phone:5:19", None: "crf_email:9:39", 3: ""}


def test_chain_field_on_held_out_sentences():
    model, held_out = pii.ChainField(pii.labelled_sentences()), pii.labelled_sentences(400, seed=99)
    right = total = 0
    for (_, gold), labels in zip(held_out, model.decode([t for t, _ in held_out]), strict=True):
        right, total = right + int((np.array(gold) == labels).sum()), total + len(gold)
    assert right / total > 0.98


def test_viterbi_matches_enumeration():
    from itertools import product

    model = pii.ChainField([], steps=0)
    r = np.random.default_rng(1)
    model.emit, model.move = r.normal(size=model.emit.shape), r.normal(size=model.move.shape)
    tokens = ["call", "+1", "(212)", "x@y.z"]
    s = model.emit[pii.token_features(tokens)].sum(axis=1)
    best = max(product(range(5), repeat=4), key=lambda p: sum(s[i, y] for i, y in enumerate(p)) + sum(model.move[a, b] for a, b in zip(p, p[1:])))
    assert tuple(model.decode([["one"], tokens, []])[1]) == best


def test_field_on_mutated_documents(spark, sf):
    """What the field adds: addresses and numbers planted in the documents, written as no base pattern has them."""
    import random

    r, model = random.Random(3), pii.ChainField(pii.labelled_sentences())
    texts, wanted = [], []
    for (t,) in spark.read.parquet(f"{sf.replace('0.001', '0.01')}/documents.parquet").select("text").collect():
        parts, at, want = [], 0, set()
        for a, b, kind in pii.base_spans(t or ""):
            if a < at or kind not in ("email", "phone"):
                continue
            if kind == "email":
                u, h = t[a:b].split("@")
                new = r.choice([f"{u} (at) {h}", f"{u}[at]{h}", f"{u} @ {h}", f"{u} [at] {h.replace('.', ' [dot] ')}", f"{u}(at){h.replace('.', '(dot)')}"])
            else:
                d = "".join(c for c in t[a:b] if c.isdigit())[1:]
                new = r.choice([f"({d[:3]}) {d[3:6]}-{d[6:]}", f"{d[:3]}-{d[3:6]}-{d[6:]}", f"{d[:3]}.{d[3:6]}.{d[6:]}", f"{d[:3]} {d[3:6]}-{d[6:]}", f"({d[:3]}){d[3:6]}-{d[6:]}"])
            parts += [t[at:a], new]
            start = sum(map(len, parts)) - len(new)
            want.add((start, start + len(new), "crf_" + kind))
            at = b
        texts.append("".join(parts) + (t or "")[at:])
        wanted.append(want)
    got_ = [{s for s in spans if s[2].startswith("crf")} for _, spans in pii.all_spans(texts, model)]
    planted, found, hit = sum(map(len, wanted)), sum(map(len, got_)), sum(len(a & b) for a, b in zip(wanted, got_))
    assert planted >= 20 and hit / planted >= 0.9 and hit / found >= 0.9, (planted, found, hit)


NAMES = (
    "row id th n c g gone hits items n_words p_good kept key body n_lines n_deleted copies label top of a b at k up down first low high runs _row _w _h _r _id _th _l _out _gone h window domain epochs last place bucket "
    "s w x l out every hash twice met base_failed words gaps hit hashes digest prefix suffix pos rank base name nulls part seq offset shard start stats none given tokens n_tokens edge before"
).split()


@pytest.mark.parametrize("kind", ["long", "string"])
def test_no_column_is_lost_or_overwritten(spark, kind):
    """Every operator that passes rows on, over a table with every internal name as a column and ids of either type."""
    from spanvalue.llm import chat, decontaminate, packing, quality, secrets, tokens

    texts = ["the of and to in that for with was on are this " * 10 + f"unlike{i}" for i in range(4)] + [None, "", "one two three four five six seven eight nine ten eleven"]
    rows = [(str(i) if kind == "string" else i, t, "en", "src1", *[f"{name}{i}" for name in NAMES]) for i, t in enumerate(texts)]
    schema = f"doc_id {kind}, text string, lang string, source string, " + ", ".join(f"`{n}` string" for n in NAMES)
    frame = spark.createDataFrame(rows, schema)
    bench = spark.createDataFrame([(1, "one two three four five six seven eight nine ten"), (None, None)], "item_id long, text string")
    passed = {r[0]: r[2:] for r in rows}
    made = {
        "clean": decontaminate.clean_documents(frame, bench), "spans": decontaminate.remove_spans(frame, bench), "lines": lines.dedup_lines(frame), "good": quality.keep_good(frame), "one": jaccard.keep_one(frame), "mix": mixing.select(frame, mixing.DEFAULT),
    }
    for name, out in made.items():
        assert out.columns[: len(frame.columns)] == frame.columns, name
        for r in out.collect():
            assert tuple(r)[2 : len(frame.columns)] == passed[r.doc_id], name
    assert made["clean"].count() == 6 and made["spans"].count() == made["lines"].count() == 7
    vocabulary = registry.vocabulary_path()
    for out in (
        decontaminate.report(frame, bench), lines.report(frame), quality.quality_verdicts(frame), jaccard.similar_components(frame), secrets.scan(frame), pii.scan(frame), tokens.token_counts(frame, vocabulary), packing.round_trip(frame, vocabulary),
    ):
        assert sorted(r.doc_id for r in out.collect()) == sorted(passed) and out.schema["doc_id"].dataType.simpleString() == frame.schema["doc_id"].dataType.simpleString()
    talk = spark.createDataFrame([(1, 0, "user", "hi", *["x"] * len(NAMES))], "conv_id long, turn long, role string, text string, " + ", ".join(f"`{n}` string" for n in NAMES))
    assert chat.digests(chat.windows(talk)).count() == 1


def test_every_query_is_registered():
    assert sorted(int(n[2:].split("_")[0]) for n in registry.QUERIES) == list(range(1, 11))


def test_components_local_and_joined_agree(spark):
    import random

    from spanvalue.llm import jaccard

    rng = random.Random(7)
    rows = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(1000 + k, 1001 + k) for k in range(40)]
    links = spark.createDataFrame([r for r in rows if r[0] != r[1]], "a long, b long")
    near, far = ({(r.c, r.label) for r in jaccard.components(links, n).collect()} for n in (1 << 19, 0))
    assert near == far
    assert jaccard.components(links.limit(0)).count() == 0
