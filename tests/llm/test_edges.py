"""Odd inputs for every operator: nulls, clashing names, repeated rows, long texts, ties, parameters at their ends; and plain versions of inner steps."""

import itertools
import json
import random
import re
import tracemalloc
import weakref

import numpy as np
import pytest
from pyspark.sql import functions as F

from xform_search.llm import chat_format, ctph, decontam, language_id, license_scan, line_dedup, near_copies, pii, quality, sentencepiece_bpe, simhash, textkit

NAMES = ["keep", "key", "t", "n", "id", "mask", "head", "root", "th", "fp", "grp", "spans", "score", "predicted", "lang_pred", "base", "places", "part", "role"]


def odd_rows(spark):
    """Repeated rows, null ids and texts, a long text, and columns with the names that operators use inside."""
    long = "the quick fox " * 20_000
    rows = [(1, "one text of words here now"), (1, "one text of words here now"), (1, "another"), (None, "no id"), (None, None), (2, None), (3, ""), (4, long)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    return docs.select("*", *[F.lit(k).alias(c) for k, c in enumerate(NAMES)], F.create_map(F.lit("a"), F.lit(1)).alias("a_map"))


def test_each_operator_takes_odd_rows(spark):
    docs = odd_rows(spark)
    bench = spark.createDataFrame([(1, "one text of words here now")], "item_id long, text string")
    path = sentencepiece_bpe.default_model_path()
    model = [("en", b"the quick fox one text"), ("de", b"der schnelle fuchs ein")]
    made = {
        "license": license_scan.digest(license_scan.scan_licenses(docs)),
        "language": language_id.identify(docs, model),
        "quality": quality.judge(docs.drop("score", "predicted"), quality.RuleEnsemble([(((0, True, 3.0),), 1.0)], 0.0)),
        "simhash": simhash.near_duplicates(docs),
        "tokens": sentencepiece_bpe.digest(sentencepiece_bpe.encode_decode(docs, path)),
        "ctph": ctph.fingerprint_with_next(docs),
        "private": pii.digest(pii.find_personal_data(docs)),
        "spans": decontam.digest(decontam.contamination_spans(docs, bench)),
        "lines": line_dedup.dedup_lines(docs, stats=True),
        "clean": decontam.decontaminate(docs, bench),
    }
    for name, frame in made.items():
        rows = frame.collect()
        assert len(rows) == 8, name
        # rows that repeat an id and a text have one answer, and rows without an id keep none
        assert sum(r["doc_id"] is None for r in rows) == 2, name
        same = [r for r in rows if r["doc_id"] == 1]
        assert len(same) == 3, name
        if name != "ctph":
            assert len({tuple(sorted(map(str, r.asDict().items()))) for r in same}) <= 2, name
    for name in ("lines", "clean"):
        assert all(r[c] == k for r in made[name].collect() for k, c in enumerate(NAMES)), name
    kept = simhash.keep_one(docs).collect()
    assert sorted((r["doc_id"], r["text"]) for r in kept if r["doc_id"] == 1) == [(1, "another"), (1, "one text of words here now")]
    assert all(r[c] == k for r in kept for k, c in enumerate(NAMES)) and {r["a_map"]["a"] for r in kept} == {1}


def test_keep_one_judges_rows_and_not_ids(spark):
    words = lambda tag, n=40: " ".join(f"{tag}{k}" for k in range(n))
    rows = [(5, words("a")), (5, words("b")), (7, words("a")), (None, words("b")), (None, words("c")), (None, words("c")), (9, words("c"))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    for find in (simhash.near_groups, near_copies.near_groups):
        kept = sorted((r["doc_id"], r["text"][:1]) for r in simhash.keep_one(docs, find).collect())
        assert kept == [(5, "a"), (5, "b"), (9, "c")]


def test_odd_distances_link_in_crowded_buckets(spark):
    rng = random.Random(4)
    for distance in (3, 4, 5):
        centre = rng.getrandbits(64)
        prints = {centre ^ sum(1 << b for b in rng.sample(range(64), rng.randint(1, 4))) for _ in range(40)}
        prints |= {p ^ (1 << 63) ^ 7 for p in list(prints)[:5]}
        values = [simhash.signed(p) for p in sorted(prints)]
        frame = spark.createDataFrame([(v,) for v in values], "fp long")
        got = [tuple(r) for r in simhash.through_centres(frame, distance).collect()]
        assert all(((a ^ b) & (2**64 - 1)).bit_count() <= distance for a, b in got)
        near = [(a, b) for a, b in itertools.combinations(values, 2) if ((a ^ b) & (2**64 - 1)).bit_count() <= distance]
        assert groups_of(values, got) == groups_of(values, near)


def groups_of(nodes, pairs):
    root = {v: v for v in nodes}
    for a, b in pairs:
        low, high = sorted((root[a], root[b]))
        root = {k: low if v == high else v for k, v in root.items()}
    return root


def test_exploded_fingerprints_are_not_sent_to_the_driver(spark, monkeypatch):
    plans = []

    def ran(frame):
        frame.collect()
        plans.append(frame._jdf.queryExecution().executedPlan().toString())
        return frame

    monkeypatch.setattr(simhash, "cut", ran)
    prints = spark.range(400).select(F.xxhash64(F.expr("id div 2")).bitwiseXOR(F.expr("id % 2")).alias("fp")).distinct()
    assert ran(simhash.links(prints, crowded=1)).count() == ran(simhash.links(prints)).count() == 200
    assert len(plans) == 4 and not any("BroadcastHashJoin" in plan.split("== Initial Plan ==")[0] for plan in plans)


def test_flips_are_all_numbers_of_so_many_bits(spark):
    for count, want in ((0, 1), (1, 64), (2, 2016)):
        got = spark.range(1).select(F.expr(simhash.flips(count))).first()[0]
        assert len(set(got)) == len(got) == want and {(x & (2**64 - 1)).bit_count() for x in got} == {count}


def test_texts_without_a_letter_have_no_language(spark):
    texts = ["½ 2² Ⅷ", "12 34", "_ - !", "", None, "日本", "ª 5", "a"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r["lang_pred"] for r in language_id.identify(docs, [("en", b"the and of"), ("fr", b"le et de")]).collect()}
    assert [got[k] == "und" for k in range(8)] == [True] * 5 + [False] * 3


def test_language_ties_are_rejected(spark):
    docs = spark.createDataFrame([(1, "zzz qqq")], "doc_id long, text string")
    got = language_id.identify(docs, [("b", b"the same text"), ("a", b"the same text")]).first()
    assert (got["lang_pred"], got["lead"], got["accepted"]) == ("b", 0.0, False)


def test_smallest_encoding_wins():
    import zstandard

    model = [("x", b"alpha beta gamma delta " * 9), ("y", b"uno dos tres cuatro " * 9)]
    for text in ("alpha gamma!", "Dos tres Uno", "neither of them"):
        sizes = []
        for _, raw in model:
            d = zstandard.ZstdCompressionDict(raw, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            c = zstandard.ZstdCompressor(level=language_id.LEVEL, dict_data=d, write_content_size=False, write_checksum=False, write_dict_id=False)
            sizes.append(len(c.compress(" ".join(re.findall("[a-z]+", text.lower())).encode())))
        judge = language_id.Judge(model)
        assert judge.sizes(text) == sizes and judge.judge(text)[0] == model[sizes.index(min(sizes))][0]


def test_license_scan_without_templates(spark):
    docs = spark.createDataFrame([(1, "under the MIT license"), (2, None)], "doc_id long, text string")
    got = {r["doc_id"]: r["labels"] for r in license_scan.digest(license_scan.scan_licenses(docs, [])).collect()}
    assert got == {1: "mit", 2: ""}


def test_long_lines_one_edit_apart(spark):
    rng = random.Random(3)
    for n in (300, 70_000):
        base = "".join(rng.choice("abcé ") for _ in range(500)) * (n // 500 + 1)
        line, m = "s" + base[: n - 2] + "e", n // 2
        texts = [line, line[:m] + line[m + 1 :], line[:m] + "#" + line[m:], line[:m] + "#" + line[m + 1 :], line[:m] + "##" + line[m:], line[:5] + "#" + line[5:m] + "#" + line[m:], line + "x", line[1:]]
        docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
        got = {r["doc_id"]: bool(r["text"]) for r in line_dedup.dedup_lines(docs).collect()}
        # the fifth is one edit from the third, the sixth from the third as well
        assert [got[k] for k in range(8)] == [True] + [False] * 7, n
        apart = [line, line[:m] + "##" + line[m:], "#" + line[:m] + "#" + line[m:]]
        docs = spark.createDataFrame(list(enumerate(apart)), "doc_id long, text string")
        assert line_dedup.dedup_lines(docs).where("text <> ''").count() == 3


def test_one_edit_by_place_equals_the_edit_distance(spark):
    rng, rows = random.Random(5), []
    for n in (1, 20, 63, 64, 65, 127, 128, 129, 300):
        for _ in range(10):
            a = "".join(rng.choice("abé😀") for _ in range(n))
            b = a
            for _ in range(rng.randrange(4)):
                i = rng.randrange(len(b) + 1)
                b = rng.choice((b[:i] + b[i + 1 :], b[:i] + "Z" + b[i:], b[:i] + "Z" + b[i + 1 :]))
            rows += [(a, b), (b, a), (a, a + "x"), (a, a + "xy")]
    frame = spark.createDataFrame([r for r in rows if r[0] != r[1]], "t1 string, t2 string")
    assert frame.where(F.expr(f"({line_dedup.one_edit(short=0)}) <> (levenshtein(t1, t2) = 1)")).count() == 0


def call(*c):
    return json.dumps({"tool_calls": [dict(zip(("id", "name", "arguments", "depends_on"), x, strict=False)) for x in c]})


def levels_of(spark, edges):
    """Levels of calls (id -> what they depend on), all in one conversation."""
    rows = [(1, 0, i, "calculate", "{}", list(d)) for i, d in edges.items()]
    calls = spark.createDataFrame(rows, "conv_id long, turn long, id string, name string, arguments string, depends_on array<string>")
    return {r["id"]: r["level"] for r in chat_format.levels(calls).collect()}


def plain_levels(edges):
    known: dict = {}
    while True:
        fresh = {i: 1 + max((known[p] for p in d if p in edges), default=-1) for i, d in edges.items() if i not in known and all(p in known for p in d if p in edges)}
        if not fresh:
            return known
        known |= fresh


def test_levels_of_chains_cycles_and_both(spark):
    chain = {f"c{k}": [f"c{k - 1}"] if k else [] for k in range(70)}
    mixed = chain | {"a": ["c69", "c3"], "b": ["a"], "c": ["b", "gone"], "x": ["y"], "y": ["z"], "z": ["y"], "w": ["x", "a"], "v": ["w"], "s": ["s"], "d": ["c", "a", "c1"], "e": ["d"], "only": ["gone"]}
    got = levels_of(spark, mixed)
    assert got == plain_levels(mixed) and got["c69"] == 69 and got["e"] == 74 and not {"x", "y", "z", "w", "v", "s"} & set(got)


def test_random_graphs_have_the_plain_levels(spark):
    rng = random.Random(1)
    for _ in range(2):
        edges = {f"n{k}": [f"n{rng.randrange(30)}" for _ in range(rng.choice((0, 1, 1, 1, 2, 3)))] if rng.random() < 0.15 else [f"n{rng.randrange(k)}" for _ in range(rng.choice((0, 1, 1, 2)))] if k else [] for k in range(30)}
        assert levels_of(spark, edges) == plain_levels({i: set(d) for i, d in edges.items()})


def test_very_long_turns_stay_whole(spark):
    text = 'x"\n' * 7_000_000
    rows = [(1, 0, "user", text), (1, 1, "assistant", "short"), (2, 0, "user", "short"), (2, 1, "assistant", text), (3, 0, "assistant", call(("b", "search", None), ("a", "search", "no json")))]
    frame = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r["call_id"]: r for r in chat_format.link(*chat_format.turns_as_calls(frame)).collect()}
    assert [got[c]["errors"] for c in ("1:0", "2:0")] == ["", ""]
    for c, prompt, answer in (("1:0", text, "short"), ("2:0", "short", text)):
        assert json.loads(got[c]["canonical"]) == {"arguments": {"prompt": prompt, "turn": 0}, "id": c, "name": "reply", "result": answer}
    odd = {r["call_id"]: r["canonical"] for r in chat_format.link(*chat_format.parsed_messages(frame)).collect()}
    assert json.loads(odd["a"])["arguments"] == {"malformed": "no json"} and json.loads(odd["b"])["arguments"] == {"malformed": None}


def test_long_arguments_are_read_as_short_ones(spark):
    long_ = "y" * 21_000_000
    given = [("k", "search", json.dumps({"query": q, "limit": 3, "a": [1.50, {"z": 1, "b": 2}]}, indent=1)) for q in ("y", long_)] + [("k", "search", json.dumps({"query": 7, "a": x})) for x in ("y", long_)]
    frame = spark.createDataFrame([(k, 0, "assistant", call(c)) for k, c in enumerate(given)], "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in chat_format.link(*chat_format.parsed_messages(frame)).collect()}
    assert [got[k]["errors"] for k in range(4)] == ["unknown:a"] * 2 + ["type:query,unknown:a"] * 2
    for short, longer in ((0, 1), (2, 3)):
        assert got[longer]["canonical"].replace(long_, "y") == got[short]["canonical"]
    assert '"a":[1.5,{"b":2,"z":1}],"limit":3,' in got[1]["canonical"]


def test_what_is_no_json_is_malformed_as_before(spark):
    odd = ["{'query':1}", '{"query":NaN}', '{"query":"a"} x', '{"query":"a","query":"b"}', "", "tru", '{"query":+1}']
    frame = spark.createDataFrame([(k, 0, "assistant", call(("k", "search", a))) for k, a in enumerate(odd)], "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r["errors"] for r in chat_format.link(*chat_format.parsed_messages(frame)).collect()}
    read = spark.createDataFrame(list(enumerate(odd)), "k long, a string").selectExpr("k", "try_parse_json(a) IS NULL AS bad")
    assert {r["k"] for r in read.where("bad").collect()} == {k for k, e in got.items() if e == "malformed"}


def edit_distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        row, last = [i], row
        for j, y in enumerate(b, 1):
            row.append(min(row[-1] + 1, last[j] + 1, last[j - 1] + (x != y)))
    return row[-1]


def test_signature_distances_and_likeness():
    rng = random.Random(2)
    word = lambda: bytes(rng.choice(b"ABCab+/") for _ in range(rng.randint(0, 64)))
    pairs = [(word(), word()) for _ in range(60)] + [(b"", b""), (b"A" * 64, b"A" * 63), (b"", b"AB")]
    assert ctph.distances(pairs).tolist() == [edit_distance(a, b) for a, b in pairs]
    some = [((0, [b"ABC", b"AB", b"A"]), (1, [b"AC", b"A", b""])), ((0, [b"A", b"", b""]), (3, [b"A", b"", b""])), ((2, [b"AB", b"B", b""]), (2, [b"AB", b"C", b""]))]
    assert ctph.likeness(some) == [0.5, 0.0, 1.0]


def test_windows_trigger_on_what_stands_before_them():
    # the same bytes after different beginnings give the same piece ends, and so the same later symbols
    rng = random.Random(6)
    tail = bytes(rng.choice(b"abcdefghij ") for _ in range(3000))
    k, (one, two) = ctph.signatures([b"A start. " + tail, b"Something else " + tail])
    assert k[0] == k[1] and all(a[-10:] == b[-10:] for a, b in zip(one, two, strict=True))
    assert ctph.likeness([((int(k[0]), one), (int(k[1]), two))])[0] > 0.9
    # texts of a chunk don't touch each other
    alone = [ctph.signatures([t])[1][0] for t in (b"x" * 50, tail, b"", b"abc")]
    assert ctph.signatures([b"x" * 50, tail, b"", b"abc"])[1] == alone


def labellings(count, segs):
    """Every way to cover tokens by candidates and single tokens outside."""
    def go(t):
        if t == count:
            yield ()
            return
        for rest in go(t + 1):
            yield ((None, None), *rest)
        for k, s in enumerate(segs):
            if s[0] == t:
                for rest in go(s[1]):
                    for y in range(len(pii.KINDS)):
                        yield ((k, y), *rest)

    return go(0)


def total_of(field, path, score):
    out, before, total = len(pii.KINDS), len(pii.KINDS), 0.0
    for k, y in path:
        label = out if k is None else y
        total += field.transitions[before, label] + (0.0 if k is None else score[k][y])
        before = label
    return total


@pytest.fixture(scope="module")
def small_field():
    rng = np.random.default_rng(3)
    kinds = len(pii.KINDS)
    return pii.Field(rng.normal(0, 0.4, (kinds, len(pii.feature_names()))), rng.normal(0, 0.4, (kinds + 1, kinds + 1)))


def test_decoding_is_the_best_of_all_labellings(small_field):
    for text in ("call 5551234 now", "at a1b2c3d4 x9y8z7w6", "mail joe99 (at) example.com"):
        tokens = [m.span() for m in pii._TOKEN.finditer(text)]
        segs = pii.segments(text, tokens)
        score = small_field.scores(segs)
        best = max(labellings(len(tokens), segs), key=lambda p: total_of(small_field, p, score))
        want = [(pii.KINDS[y], segs[k][2], segs[k][3]) for k, y in best if k is not None]
        assert small_field.decode(text, tokens) == want


def test_gradient_is_that_of_the_likelihood(small_field):
    text, gold = "call 5551234 now", [("phone", 5, 12)]
    tokens = [m.span() for m in pii._TOKEN.finditer(text)]
    segs = pii.segments(text, tokens)
    truth = {(a, b): pii.KINDS.index(k) for k, a, b in gold}

    def likelihood(field):
        score = field.scores(segs)
        every = [total_of(field, p, score) for p in labellings(len(tokens), segs)]
        path, t = [], 0
        while t < len(tokens):
            hit = next((k for k, s in enumerate(segs) if s[0] == t and (s[2], s[3]) in truth), None)
            path.append((hit, truth[segs[hit][2], segs[hit][3]]) if hit is not None else (None, None))
            t = segs[hit][1] if hit is not None else t + 1
        top = max(every)
        return total_of(field, path, score) - top - np.log(np.exp(np.array(every) - top).sum())

    moved = pii.Field(small_field.weights.copy(), small_field.transitions.copy())
    pii.ascend(moved, text, gold, 1.0)
    decay = 1e-3
    for attribute in ("weights", "transitions"):
        old = getattr(small_field, attribute)
        grad = getattr(moved, attribute) - old + decay * old
        for place in [np.unravel_index(k, old.shape) for k in np.argsort(-np.abs(grad), axis=None)[:3]]:
            shifted = []
            for step in (1e-5, -1e-5):
                other = pii.Field(small_field.weights.copy(), small_field.transitions.copy())
                getattr(other, attribute)[place] += step
                shifted.append(likelihood(other))
            assert abs((shifted[0] - shifted[1]) / 2e-5 - grad[place]) < 1e-4


def test_workers_give_memory_back():
    textkit.powers(1000)
    assert textkit._POWERS
    out = list(textkit.freed(lambda batches: (b for b in batches))([1, 2]))
    assert out == [1, 2] and not textkit._POWERS


def test_pipeline_on_empty_tables(spark, tmp_path):
    import corpus_pipeline

    spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_lasso_meets_the_conditions_of_its_optimum():
    rng = np.random.default_rng(1)
    z = rng.standard_normal((300, 8))
    y = (z[:, 0] - 0.7 * z[:, 3] + 0.3 * rng.standard_normal(300) > 0).astype(float)
    for penalty in (0.02, 0.1):
        w, b = quality.lasso(z, y, penalty, (np.zeros(8), 0.0), 20_000)
        residual = 1 / (1 + np.exp(-(z @ w + b))) - y
        slope = z.T @ residual / len(y)
        assert abs(residual.mean()) < 1e-3 and w[0] > 0 > w[3]
        assert all(abs(s + penalty * np.sign(k)) < 2e-3 if k else abs(s) < penalty + 2e-3 for s, k in zip(slope, w, strict=True))
    assert (w == 0).any()


def test_first_split_has_the_largest_gain():
    rng = np.random.default_rng(2)
    x = rng.standard_normal((120, 3))
    grad, hess, least = rng.standard_normal(120) + (x[:, 1] > 0.4), rng.uniform(0.1, 0.3, 120), 5
    edges = [np.quantile(x[:, f], np.linspace(0, 1, 9)[1:-1]) for f in range(3)]
    codes = np.stack([np.searchsorted(e, x[:, f], "left") for f, e in enumerate(edges)], axis=1)
    part = lambda rows: grad[rows].sum() ** 2 / (hess[rows].sum() + 1.0)
    gains = {(f, float(e)): part(x[:, f] <= e) + part(x[:, f] > e) - part(np.ones(120, bool)) for f in range(3) for e in edges[f] if least <= (x[:, f] <= e).sum() <= 120 - least}
    rules, values = quality.grow(x, codes, edges, grad, hess, least)
    f, above, at = rules[0][0]
    assert not above and (f, at) == max(gains, key=gains.get)
    assert all(len(r) <= quality.DEPTH for r in rules) and all(quality.holds(r, x).sum() >= least for r in rules)
    leaf = next(r for r in rules if not any(o[: len(r)] == r and len(o) > len(r) for o in rules))
    rows = quality.holds(leaf, x)
    assert np.allclose(values[rows], grad[rows].sum() / (hess[rows].sum() + 1.0))


def test_a_cluster_must_name_its_shared_folder(monkeypatch):
    class Context:
        master = "spark://host:7077"

    class Session:
        sparkContext = Context()

        class conf:
            @staticmethod
            def get(_, other=None):
                return other

    with pytest.raises(ValueError, match="checkpoint"):
        textkit.shared_folder(Session())


def test_a_written_step_is_let_go_before_the_driver_tidies(spark, monkeypatch):
    made, seen = [], []

    def step():
        frame = spark.range(10).groupBy((F.col("id") % 3).alias("k")).count()
        made.append(weakref.ref(frame))
        return frame

    monkeypatch.setattr(textkit, "tidy", lambda spark: seen.append([r() is None for r in made]))
    kept = [textkit.cut(step()) for _ in range(2)]
    assert seen == [[True], [True, True]] and [k.count() for k in kept] == [3, 3]


def test_the_drivers_jvm_gives_back_what_it_has_freed_outside_its_heap(spark):
    jvm = spark.sparkContext._jvm
    pid = jvm.java.lang.ProcessHandle.current().pid()

    def held():
        return sum(int(x) for x in re.findall(r"Rss(?:Anon|Shmem):\s+(\d+)", open(f"/proc/{pid}/status").read())) / 1024

    def deflater():
        made = jvm.java.util.zip.Deflater()
        made.setInput(b"some text " * 6000)
        made.finish()
        made.deflate(bytearray(70_000))
        return made

    textkit.tidy(spark)
    made = [deflater() for _ in range(400)]
    # every twentieth stays, so that what is freed lies between
    for k, one in enumerate(made):
        if k % 20:
            one.end()
    for _ in range(2):
        jvm.System.gc()
    collected = held()
    textkit.tidy(spark)
    assert collected - held() > 40


def test_stretches_are_copied_without_a_number_for_every_byte():
    rng = np.random.default_rng(3)
    flat, size = rng.integers(0, 256, 5000, dtype=np.uint8), rng.integers(0, 9, 500_000)
    start = rng.integers(0, 4900, 500_000)
    tracemalloc.start()
    got = sentencepiece_bpe.spread(flat, start, size)
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert most < 10 * len(got)
    assert got.tobytes() == b"".join(flat[a : a + n].tobytes() for a, n in zip(start.tolist(), size.tolist(), strict=True))
    assert not len(sentencepiece_bpe.spread(flat, start[:0], size[:0]))
