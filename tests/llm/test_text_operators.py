"""Each operator against a plain version on small tables, and its edge cases."""

import hashlib
import random
import re
import zlib
from itertools import combinations

import pytest
import xxhash
from pyspark.sql import functions as F

from xform_search.llm import chat_format, ctph, decontam, language_id, license_scan, line_dedup, pii, quality, sentencepiece_bpe, simhash

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, n_words long, fp string, score double"


def lower(text):
    return re.sub("[A-Z]", lambda m: m.group().lower(), text or "")


def alnum(text):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(text))


def table(spark, texts, first=0):
    rows = [(first + k, t, "en", "s", len(t) if t is not None else None, 1, "x", 0.5) for k, t in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(7)
    words = ["the", "of", "License", "MIT", "mit", "über", "naïve", "x1", "42", "Apache", "general", "public", "end."]
    out = [" ".join(rng.choice(words) for _ in range(rng.randint(1, 60))) for _ in range(60)]
    out += out[:5] + [None, "", " ", "\n\n", "a", "word " * 3000, "x" * 5000, "Released under the MIT License.\nnext", "Licensed under CC BY-NC 4.0."]
    return out


def empty(spark):
    return table(spark, [])


def test_decontamination_matches_plain_windows(spark, texts):
    rng = random.Random(3)
    pool = [t for t in texts if t]
    items = [(f"i{k}", " ".join(alnum(rng.choice(pool))[:n])) for k, n in enumerate([12, 10, 30, 9, 3, 1, 15, 40])] + [("none", ""), ("null", None), ("i0", "of the")]
    bench = spark.createDataFrame(items, "item_id string, text string")
    want = {}
    for k, t in enumerate(texts):
        w, hit, found = alnum(t), set(), set()
        for item, b in items:
            b = alnum(b)
            n = min(10, len(b))
            for i in range(len(b) - n + 1 if n else 0):
                for j in range(len(w) - n + 1):
                    if w[j : j + n] == b[i : i + n]:
                        hit |= set(range(j, j + n))
                        found.add(item)
        want[k] = (len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit))
    spans = decontam.contamination_spans(table(spark, texts), bench)
    got = {r["doc_id"]: tuple(r)[1:] for r in decontam.digest(spans).collect()}
    assert got == want
    clean = {r["doc_id"]: r["text"] for r in decontam.decontaminate(table(spark, texts), bench).collect()}
    for k, t in enumerate(texts):
        if not want[k][4]:
            assert clean[k] == t
        else:
            assert len(alnum(clean[k])) == want[k][0] - want[k][1]
    assert decontam.decontaminate(table(spark, texts), bench.limit(0)).count() == len(texts)
    assert decontam.contamination_spans(empty(spark), bench).count() == 0


def test_benchmark_in_blocks_gives_the_same_spans(spark, texts, monkeypatch):
    items = [(k, " ".join(alnum(t)[:20])) for k, t in enumerate(texts[:20])]
    bench = spark.createDataFrame(items, "item_id long, text string")
    docs = table(spark, texts)
    one = {tuple(r) for r in decontam.digest(decontam.contamination_spans(docs, bench)).collect()}
    monkeypatch.setattr(decontam.blocks, "__defaults__", (300,))
    assert {tuple(r) for r in decontam.digest(decontam.contamination_spans(docs, bench)).collect()} == one


def test_fm_index_counts_and_locates():
    import numpy as np

    rng = np.random.default_rng(1)
    text = np.concatenate((rng.integers(1, 5, 400), [0]))
    index = decontam.FMIndex(text, 5)
    for n in (1, 2, 3, 5):
        for _ in range(20):
            phrase = rng.integers(1, 5, n)
            low, high = index.search(phrase[None, :], np.array([n]))
            want = [i for i in range(len(text) - n) if (text[i : i + n] == phrase).all()]
            assert sorted(index.locate(np.arange(low[0], max(low[0], high[0]))).tolist()) == want


def test_sentencepiece_equals_the_library(spark, texts):
    library = pytest.importorskip("sentencepiece")
    path = sentencepiece_bpe.default_model_path()
    sp = library.SentencePieceProcessor(model_file=path)
    rng = random.Random(5)
    more = ["".join(rng.choice("abthe ▁\n\té中😀<s>0") for _ in range(rng.randint(0, 50))) for _ in range(150)] + [" " * 400, "ab" * 400, "é" * 300]
    rows = [*texts, *more]
    got = sentencepiece_bpe.encode_decode(table(spark, rows), path).collect()
    assert len(got) == len(rows)
    for r in got:
        want = sp.encode(rows[r["doc_id"]] or "")
        assert r["ids"] == want and r["decoded"] == sp.decode(want)
    assert sentencepiece_bpe.encode_decode(empty(spark), path).count() == 0


def plain_simhash(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", lower(text))
    h = [xxhash.xxh64_intdigest(" ".join(w[i : i + 4]).encode(), 42) for i in range(max(1, len(w) - 3))] if w else []
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0


def plain_components(prints, distance=4):
    root = list(range(len(prints)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, j in combinations(range(len(prints)), 2):
        if (prints[i] ^ prints[j]).bit_count() <= distance:
            a, b = sorted((find(i), find(j)))
            root[b] = a
    return [find(i) for i in range(len(prints))]


def test_simhash_components(spark, texts):
    rng = random.Random(2)
    base = [" ".join(rng.choice("abcdefgh") for _ in range(90)) for _ in range(6)]
    near = []
    for b in base:
        for _ in range(12):
            w = b.split()
            w[rng.randrange(90)] = "zz"
            near.append(" ".join(w))
    rows = [*texts, *base, *near]
    prints = [plain_simhash(t) for t in rows]
    want = {k: (f"{p:016x}", c) for (k, p), c in zip(enumerate(prints), plain_components(prints), strict=True)}
    got = simhash.near_duplicates(table(spark, rows)).select("doc_id", simhash.hex16("fp").alias("h"), "component_id").collect()
    assert {r["doc_id"]: (r["h"], r["component_id"]) for r in got} == want
    kept = {r["doc_id"] for r in simhash.keep_one(table(spark, rows)).collect()}
    assert kept == set(plain_components(prints))
    twice = table(spark, rows).unionByName(table(spark, rows))
    assert simhash.keep_one(twice).count() == len(kept)
    assert simhash.near_duplicates(empty(spark)).count() == 0


def test_crowded_buckets_link_through_centres(spark):
    rng = random.Random(4)
    centre = rng.getrandbits(64)
    prints = {centre}
    while len(prints) < 120:
        x = centre
        for b in rng.sample(range(64), rng.randint(1, 3)):
            x ^= 1 << b
        prints.add(x)
    prints |= {rng.getrandbits(64) for _ in range(20)}
    rows = [(simhash.signed(p),) for p in sorted(prints)]
    frame = spark.createDataFrame(rows, "fp long")
    for crowded in (4, 256):
        got = simhash.components(simhash.links(frame, crowded=crowded)).collect()
        groups = {}
        for r in got:
            groups.setdefault(r["root"], set()).add(r["node"])
        values = [r[0] for r in rows]
        want = {}
        for v, c in zip(values, plain_components([v & (2**64 - 1) for v in values]), strict=True):
            want.setdefault(c, set()).add(v)
        assert sorted(map(sorted, groups.values())) == sorted(sorted(x) for x in want.values() if len(x) > 1)


def test_license_phrases_and_templates(spark, texts):
    got = {r["doc_id"]: r for r in license_scan.digest(license_scan.scan_licenses(table(spark, texts))).collect()}
    phrases = [(p.split(), label) for p, label in license_scan.BASE.items()]
    sets = [(label, set(alnum(t))) for label, t in license_scan.TEMPLATES]
    for k, t in enumerate(texts):
        w = alnum(t)
        places = [(i, label) for p, label in phrases for i in range(len(w)) if w[i : i + len(p)] == p]
        found = set()
        for wide in (False, True):
            for block in re.split("\n\n|\\Z" if wide else "\n", t or ""):
                own = set(alnum(block))
                hit = [(label, s) for label, s in sets if (len(s) >= license_scan.LONG_TEMPLATE) == wide and len(s & own) >= license_scan.THRESHOLD * len(s) - 1e-9]
                found |= {label for label, s in hit if not any(s < other for _, other in hit)}
        r = got[k]
        assert (r["n_words"], r["n_base"]) == (len(w), len(places))
        assert r["first_word"] == (min(i for i, _ in places) if places else None)
        assert r["last_word"] == (max(i for i, _ in places) if places else None)
        assert r["base_labels"] == ",".join(sorted({x for _, x in places}))
        assert r["labels"] == ",".join(sorted({x for _, x in places} | found))
    assert got[len(texts) - 1]["labels"] == "cc-by-nc"


def test_language_by_compression(spark):
    rng = random.Random(1)
    syllables = {"en": ["th", "ing", "er", "and", "sh"], "de": ["sch", "ung", "ein", "ich", "keit"], "es": ["ción", "ado", "que", "ll", "mente"]}
    make = lambda lang, n: " ".join("".join(rng.choice(syllables[lang]) for _ in range(rng.randint(1, 4))) for _ in range(n))
    rows = [(k, make(lang, 80), lang) for k, lang in enumerate(["en", "de", "es"] * 40)] + [(900, None, "en"), (901, "12 34!", "en"), (902, "", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = language_id.fit(docs.where("doc_id < 60"))
    assert {n for n, _ in model} == {"en", "de", "es"} and all(len(d) <= language_id.DICTIONARY for _, d in model)
    got = {r["doc_id"]: r for r in language_id.identify(docs, model).collect()}
    assert all(got[k]["lang_pred"] == lang for k, _, lang in rows if 60 <= k < 900)
    assert [got[k]["lang_pred"] for k in (900, 901, 902)] == ["und"] * 3
    assert language_id.identify(docs, language_id.fit(docs.limit(0))).where("lang_pred <> 'und'").count() == 0
    marks = docs.select("doc_id", language_id.held_out(4, 2).alias("h")).collect()
    assert all(r["h"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in marks)


def test_quality_rules_separate_and_compile(spark):
    rng = random.Random(6)
    good = [" ".join("word" + rng.choice("abcdef") * rng.randint(1, 3) for _ in range(60)) + "." for _ in range(120)]
    bad = [" | ".join(rng.choice("xyz") * 4 for _ in range(40)) for _ in range(60)]
    docs = table(spark, [*good, *bad, None, ""])
    labels = spark.createDataFrame([(k, int(k < 120), 0) for k in range(180)] + [(5, None, 0)], "doc_id long, quality int, toxic int")
    model = quality.fit(docs, labels)
    got = {r["doc_id"]: r for r in quality.judge(docs.select("doc_id", "text"), model).collect()}
    assert all(got[k]["predicted"] == int(k < 120) for k in range(180))
    assert all(0 <= r["score"] <= 1 for r in got.values()) and len(got) == 182
    import numpy as np

    rows = quality.with_statistics(docs.select("doc_id", "text")).orderBy("doc_id").collect()
    x = np.array([[r[f"__s_{n}"] for n in quality.NAMES] for r in rows])
    assert np.allclose(model.score(x), [got[r["doc_id"]]["score"] for r in rows])
    assert quality.judge(docs, quality.fit(docs, labels.limit(0))).where("score <> 0.5").count() == 0


def plain_lines(texts):
    seen, out = [], []
    for t in texts:
        if t is None:
            out.append(None)
            continue
        kept = []
        for line in t.split("\n"):
            s = line.strip(" ")
            if s:
                near = [o for o in seen if min(len(s), len(o)) >= line_dedup.NEAR_CHARS]
                dup = s in seen or any(within_one(s, o) for o in near)
                seen.append(s)
                if dup:
                    continue
            kept.append(line)
        out.append("\n".join(kept))
    return out


def within_one(a, b):
    if abs(len(a) - len(b)) > 1:
        return False
    if len(a) == len(b):
        return sum(x != y for x, y in zip(a, b, strict=True)) <= 1
    a, b = sorted((a, b), key=len)
    return any(b[:i] + b[i + 1 :] == a for i in range(len(b)))


def test_line_dedup_against_all_pairs(spark):
    rng = random.Random(8)
    base = ["".join(rng.choice("abcdé ") for _ in range(n)) for n in (19, 20, 21, 22, 31, 32, 33, 34, 63, 64, 65, 66, 127, 128, 129, 130, 200, 400)]
    lines = list(base)
    for b in base * 6:
        i = rng.randrange(len(b))
        lines.append(rng.choice((b[:i] + b[i + 1 :], b[:i] + "z" + b[i:], b[:i] + "z" + b[i + 1 :], b, " " + b + " ", b[:i] + "yy" + b[i:], "aaaa" * 8, "aaaa" * 8 + "a")))
    rng.shuffle(lines)
    texts = ["\n".join(lines[k : k + 4]) for k in range(0, len(lines), 4)] + [None, "", "\n\n", lines[0]]
    want = plain_lines(texts)
    got = {r["doc_id"]: r["text"] for r in line_dedup.dedup_lines(table(spark, texts)).collect()}
    assert [got[k] for k in range(len(texts))] == want
    assert line_dedup.dedup_lines(empty(spark)).count() == 0
    assert line_dedup.dedup_lines(table(spark, texts)).columns == table(spark, texts).columns


def whole_plan(made):
    return made._jdf.queryExecution().toString()


def test_native_operators_run_no_python(spark, texts, monkeypatch):
    # with nothing written in between, one plan holds all steps
    monkeypatch.setattr(line_dedup, "cut", lambda df: df)
    monkeypatch.setattr(chat_format, "cut", lambda df: df)
    talk = spark.createDataFrame([(1, 0, "user", "x"), (1, 1, "assistant", "y")], "conv_id long, turn long, role string, text string")
    for made in (line_dedup.dedup_lines(table(spark, texts)), chat_format.link(*chat_format.turns_as_calls(talk))):
        plan = whole_plan(made)
        assert "Join" in plan and not re.search("Python|Arrow|Pandas", plan)
    assert re.search("Arrow", whole_plan(simhash.with_fingerprints(table(spark, texts))))


def test_tool_calls_are_linked_levelled_and_validated(spark):
    import json

    call = lambda *c: json.dumps({"tool_calls": [dict(zip(("id", "name", "arguments", "depends_on"), x, strict=False)) for x in c]})
    rows = [
        (1, 0, "user", "find it"),
        (1, 1, "assistant", call(("b", "search", {"query": "x", "limit": 2}, ["a"]), ("a", "calculate", {"expression": "1+1"}), ("c", "search", {"limit": "two", "more": 1}, ["a", "b", "gone"]))),
        (1, 2, "tool", json.dumps({"tool_call_id": "a", "content": "2"})),
        (1, 3, "tool", json.dumps({"tool_call_id": "nobody", "content": "?"})),
        (2, 0, "assistant", call(("p", "calculate", {"expression": "1"}, ["q"]), ("q", "calculate", {"expression": "2"}, ["p"]), ("r", "other", {}))),
        (2, 1, "assistant", "{broken"),
        (3, None, "user", None),
    ]
    frame = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r["call_id"]: r for r in chat_format.link(*chat_format.parsed_messages(frame)).collect()}
    assert {k: r["level"] for k, r in got.items()} == {"a": 0, "b": 1, "c": 2, "p": None, "q": None, "r": 0, "nobody": None}
    assert {k: r["status"] for k, r in got.items() if r["status"] != "open"} == {"a": "linked", "nobody": "orphan"}
    assert got["b"]["errors"] == "" and got["c"]["errors"] == "type:limit,missing:query,unknown:more" and got["r"]["errors"] == "unknown tool"
    assert got["b"]["canonical"] == '{"arguments":{"limit":2,"query":"x"},"id":"b","name":"search","result":null}'
    plain = chat_format.link(*chat_format.turns_as_calls(frame)).collect()
    assert [(r["call_id"], r["status"]) for r in plain if r["name"]] == [("1:0", "linked")]
    assert chat_format.link(*chat_format.turns_as_calls(frame.limit(0))).count() == 0


def test_fingerprints_follow_the_next_document(spark, texts):
    got = {r["doc_id"]: r for r in ctph.fingerprint_with_next(table(spark, texts)).collect()}
    rows = [t or "" for t in texts]
    for k, t in enumerate(rows):
        after = rows[(k + 1) % len(rows)]
        half = len(t) // 2
        want = t[: len(t) - half] + after[:half]
        assert got[k]["edited_sha256"] == hashlib.sha256(want.encode()).hexdigest() and got[k]["n_chars"] == len(t)
        assert got[k]["fingerprint"] == ctph.shown(*[x[0] for x in ctph.signatures([t.encode()])])
        assert got[k]["edited_fingerprint"] == ctph.shown(*[x[0] for x in ctph.signatures([want.encode()])])
        if t == after:
            assert got[k]["near_next"] == 1.0
        assert 0 <= got[k]["near_edited"] <= 1
    assert ctph.fingerprint_with_next(empty(spark)).count() == 0
    alone = ctph.fingerprint_with_next(table(spark, ["abcd"])).collect()
    assert alone[0]["edited_sha256"] == hashlib.sha256(b"abab").hexdigest()


def test_personal_data(spark, texts):
    more = ["mail x.y@a.b.co, a@b c@d.e@f.g 1.2.3.4 999.1.1.1 1.2.3.4.5", "4111 1111 1111 1111 +1 (017) 555-7713 +12", 'api_key: "' + "0a1b" * 10 + '"', "call (555) 123-4567 now, in 2024", "7" * 3000, "a" * 3000 + "@"]
    rows = [*texts, *more]
    kinds = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}
    got = {r["doc_id"]: r for r in pii.digest(pii.find_personal_data(table(spark, rows))).collect()}
    for k, t in enumerate(rows):
        want = []
        for kind, pattern in kinds.items():
            for m in re.finditer(pattern, t or ""):
                d = re.sub("[^0-9]", "", m.group())
                if kind == "ip" and max(map(int, m.group().split("."))) > 255 or kind == "card" and not (12 <= len(d) <= 19 and pii.luhn(d)) or kind == "phone" and not 9 <= len(d) <= 15:
                    continue
                want.append((kind, *m.span()))
        want = pii.ordered(want)
        assert got[k]["base_sha256"] == hashlib.sha256(",".join(f"{a}:{b}:{c}" for a, b, c in want).encode()).hexdigest()
        assert [got[k][f"n_{x}"] for x in kinds] == [sum(w[0] == x for w in want) for x in kinds]
        assert {f"{a}:{b}:{c}" for a, b, c in want} <= set(got[k]["spans"].split(",")) | {""}
    n = len(texts)
    assert "secret:10:50" in got[n + 2]["spans"] and "phone:5:19" in got[n + 3]["spans"] and got[n + 3]["n_phone"] == 0


def test_field_on_unseen_sentences():
    field, rng = pii.fitted(), random.Random(77)
    good = found = true = 0
    for _ in range(120):
        text, spans = pii.sentence(rng)
        got = field.decode(text, [m.span() for m in pii._TOKEN.finditer(text)])
        good, found, true = good + len(set(got) & set(spans)), found + len(got), true + len(spans)
    assert good / found > 0.9 and good / true > 0.85


def test_pipeline_keeps_whole_tables(spark, tmp_path):
    import corpus_pipeline

    rng = random.Random(9)
    docs = [" ".join(rng.choice(["alpha", "beta", "gamma", "delta"]) + str(rng.randrange(500)) for _ in range(60)) for _ in range(30)]
    passage = " ".join(f"bench{k}" for k in range(15))
    docs += [docs[0], docs[1] + "\n" + docs[2], docs[3] + " " + passage, None, ""]
    table(spark, docs).select("doc_id", "text", "lang", "source", "n_chars").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(k, 1, 0) for k in range(20)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(1, passage)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    rows = {r["doc_id"]: r for r in corpus_pipeline.run(spark, str(tmp_path)).collect()}
    assert len(corpus_pipeline.STAGES) == 5
    # the copy loses its lines to the first document, then stands for all texts left empty
    assert rows[30]["decoded"] == "" and not {33, 34} & set(rows)
    assert all("bench3" not in r["decoded"] for r in rows.values())
    assert all(rows[k]["decoded"] == docs[k] for k in range(30))


def test_empty_tables_and_clashing_columns(spark, texts):
    none = empty(spark)
    assert license_scan.digest(license_scan.scan_licenses(none)).count() == 0
    assert pii.digest(pii.find_personal_data(none)).count() == 0
    assert language_id.identify(none, [("en", b"the and of")]).count() == 0
    assert quality.judge(none, quality.RuleEnsemble([], 0.0)).count() == 0
    names = ["keep", "key", "t", "n", "id", "mask", "head", "root", "__x1", "ids", "spans", "copies", "label"]
    docs = table(spark, texts).select("*", *[F.lit(k).alias(c) for k, c in enumerate(names)])
    bench = spark.createDataFrame([(1, "the of License MIT mit")], "item_id long, text string")
    for made in (line_dedup.dedup_lines(docs), simhash.keep_one(docs), decontam.decontaminate(docs, bench)):
        assert made.columns == docs.columns
        rows = made.collect()
        assert rows and all(r[c] == k for r in rows for k, c in enumerate(names))
    assert simhash.near_duplicates(docs).count() == ctph.fingerprint_with_next(docs).count() == len(texts)


def test_repeated_rows_and_null_ids(spark):
    line = "a line that is long enough to count here"
    rows = [(1, line + "\nshort"), (1, line + "\nshort"), (2, line), (None, line), (None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = [(r["doc_id"], r["text"]) for r in line_dedup.dedup_lines(docs).collect()]
    assert sorted(got, key=str) == sorted([(1, "short"), (1, "short"), (2, ""), (None, line), (None, None)], key=str)
    assert simhash.near_duplicates(docs).count() == ctph.fingerprint_with_next(docs).count() == 5
    assert sorted((r["doc_id"] for r in simhash.keep_one(docs).collect()), key=str) == [1, 2, None]


def test_queries_are_registered():
    import __spark_entry__ as entry

    names = entry.queries()
    assert [sum(n.startswith(f"op{k}_") for n in names) for k in range(1, 11)] == [1] * 10 and "pipeline" in names
    assert set(entry.oracle_sql()) <= set(names)


def test_near_copies_stage_finds_every_pair_of_similarity_four_fifths(spark, texts):
    import corpus_pipeline
    from xform_search.llm import near_copies

    rng = random.Random(31)
    rows = [*texts]
    for n in (4, 5, 6, 9, 40, 90, 300):
        base = [f"w{rng.randrange(400)}" for _ in range(n)]
        # scattered changes: about ten bits of a fingerprint, but a similarity on both sides of 0.8
        for changes in (0, 1, 1, 2, 3, 4, 5, 6, 8):
            own = list(base)
            for i in rng.sample(range(n), min(n, changes * n // 90 + (changes > 0))):
                own[i] = f"z{rng.randrange(10**6)}"
            rows.append(" ".join(own))
    passage = " ".join(f"p{k}" for k in range(12))
    rows += [" ".join(f"q{rng.randrange(10**6)}" for _ in range(30)) + " " + passage for _ in range(30)]

    def shingles(text):
        w = re.findall(r"[^\x20\x09-\x0D]+", lower(text))
        return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()

    sets = [shingles(t) for t in rows]
    root = list(range(len(rows)))
    for i, j in combinations(range(len(rows)), 2):
        both = len(sets[i] | sets[j])
        if not both or 5 * len(sets[i] & sets[j]) >= 4 * both:
            a, b = sorted((root[i], root[j]))
            root = [a if r == b else r for r in root]
    docs = table(spark, rows)
    got = {r["doc_id"]: r["component_id"] for r in near_copies.near_copies(docs, crowded=1).collect()}
    assert [got[k] for k in range(len(rows))] == root
    # and with buckets of the usual size
    assert {r["doc_id"] for r in corpus_pipeline.keep_one_of_each_group(spark, docs, "").collect()} == set(root)


def test_spans_of_repeated_and_null_ids_in_blocks(spark, monkeypatch):
    items = [(k, " ".join(f"i{k}w{j}" for j in range(12))) for k in range(12)]
    bench = spark.createDataFrame(items, "item_id long, text string")
    rows = [(1, items[0][1]), (1, items[1][1] + " tail"), (1, "clean"), (None, items[2][1]), (None, "x y"), (None, None), (2, items[3][1]), (2, items[3][1])]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    one = sorted((tuple(r) for r in decontam.contamination_spans(docs, bench).collect()), key=str)
    monkeypatch.setattr(decontam.blocks, "__defaults__", (200,))
    assert len(list(decontam.blocks(bench))) > 2
    assert sorted((tuple(r) for r in decontam.contamination_spans(docs, bench).collect()), key=str) == one and len(one) == len(rows)


def test_decontamination_in_blocks_cuts_once(spark, monkeypatch):
    # neighbouring items share six words, so a passage's rest would fall under the window if items were cut one after another
    words = [f"w{j}" for j in range(80)]
    items = [(k, " ".join(words[6 * k : 6 * k + 12])) for k in range(11)] + [(100, " ".join(f"c{j}" for j in range(12)))]
    bench = spark.createDataFrame(items, "item_id long, text string")
    rows = [" ".join(["aa", *words[:72], "zz"]), " ".join(words[3:21]), "c0 c1 c2 c3 c4 c5 " + items[4][1] + " c6 c7 c8 c9 c10 c11", items[0][1] + "\n" + items[100 - 90][1], None, "", "clean text"]
    docs = table(spark, rows + rows[:2])
    one = sorted((tuple(r) for r in decontam.decontaminate(docs, bench).collect()), key=str)
    monkeypatch.setattr(decontam.blocks, "__defaults__", (120,))
    assert len(list(decontam.blocks(bench))) > 2
    made = decontam.decontaminate(docs, bench)
    assert made.columns == docs.columns and sorted((tuple(r) for r in made.collect()), key=str) == one


def test_line_dedup_stage_drops_short_repeats(spark):
    import corpus_pipeline

    long = "a line that is long enough to be near another"
    docs = ["one\n\ntwo\nx", "two\n\n one \nthree\n\nx", long + "\ntwa", long + "!\none"]
    got = {r["doc_id"]: r["text"] for r in corpus_pipeline.drop_repeated_lines(spark, table(spark, docs), "").collect()}
    assert [got[k] for k in range(4)] == [docs[0], "\nthree\n", long + "\ntwa", ""]


def test_windows_find_what_whole_lines_hold():
    field, rng = pii.fitted(), random.Random(5)
    text = "on 12 may please write joe99 (at) example.com"
    assert ("email", text.index("joe99"), len(text)) in pii.added_spans(text, [], field)
    for country, size in (("FR", 23), ("PL", 24), ("MT", 27), ("XX", 30)):
        body = "".join(rng.choice("0123456789") for _ in range(size))
        value = f"{country}{98 - int(body + ''.join(str(int(c, 36)) for c in country) + '00') % 97:02d}{body}"
        value = " ".join(value[k : k + 4] for k in range(0, len(value), 4))
        text = f"please pay to IBAN {value} today"
        assert ("iban", 19, 19 + len(value)) in pii.added_spans(text, [], field)
    for _ in range(80):
        line = "  ".join(pii.sentence(rng)[0] + " ".join(["word"] * rng.randrange(30)) for _ in range(3))
        assert pii.added_spans(line, [], field) == field.decode(line, [m.span() for m in pii._TOKEN.finditer(line)])


def test_conversations_may_use_the_same_identifiers(spark):
    import json

    call = lambda *c: json.dumps({"tool_calls": [dict(zip(("id", "name", "arguments", "depends_on"), x, strict=False)) for x in c]})
    rows = [
        (1, 0, "assistant", call(("call_1", "calculate", {"expression": "1"}), ("call_2", "calculate", {"expression": "2"}, ["call_1"]))),
        (1, 1, "tool", json.dumps({"tool_call_id": "call_1", "content": "one"})),
        (2, 0, "assistant", call(("call_2", "calculate", {"expression": "3"}), ("call_1", "calculate", {"expression": "4"}, ["call_2"]))),
        (2, 1, "tool", json.dumps({"tool_call_id": "call_2", "content": "three"})),
        (3, 0, "tool", json.dumps({"tool_call_id": "call_1", "content": "stray"})),
    ]
    frame = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {(r["conv_id"], r["call_id"]): (r["level"], r["status"], r["copies"], r["answers"]) for r in chat_format.link(*chat_format.parsed_messages(frame)).collect()}
    assert got == {(1, "call_1"): (0, "linked", 1, 1), (1, "call_2"): (1, "open", 1, 0), (2, "call_2"): (0, "linked", 1, 1), (2, "call_1"): (1, "open", 1, 0), (3, "call_1"): (None, "orphan", 0, 1)}
