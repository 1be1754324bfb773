"""The operators against SQL, brute force and the defined cases: null and repeated ids, empty and long texts, ties, clashing names."""

import collections
import hashlib
import random
import re
import zlib

import numpy as np
from setmatch import _tokenizer_assets as P
import pytest
import regex
import tiktoken
from pyspark.sql import functions as F
from tokenizers import Tokenizer

import corpus_pipeline
from setmatch.llm import bpe, decontaminate, line_dedup, minhash_dedup, quality_classifier, quality_rules, queries, rlz_dedup, secret_scan, suffix_dedup, token_files
from setmatch.llm.common import Stages
from tests.oracle import compare, connect

SF = "/root/testdata/sf0.001"
WIDE = "doc_id long, text string, id string, tid string, key string, data string, packed string, bucket string, component string, leaked_id string, n string, row string"


def wide(rows):
    return [(i, t, *"abcdefghij") for i, t in rows]


def odd_rows():
    """Null and repeated doc_ids, equal rows, null, empty and blank texts, a very long one, and passages shared by all kinds."""
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(2, 8)))
    text = lambda n: " ".join(word() for _ in range(n))
    shared = text(60)
    twin = text(80)
    return [
        (5, f"{text(30)} {shared} {text(30)}"),
        (5, text(120)),
        (6, f"{text(10)}\n{shared}\n{text(40)}"),
        (None, f"{text(25)} {shared}"),
        (None, f"{shared} {text(25)}"),
        (None, text(90)),
        (7, twin),
        (7, twin),
        (8, twin + " " + word()),
        (9, None),
        (None, None),
        (10, ""),
        (11, " \n\t "),
        (12, " ".join([text(7)] * 40)),
        (13, text(30_000) + " " + shared + " " + text(10)),
        (-3, "one"),
        (14, twin.upper()),
    ]


@pytest.fixture(scope="module")
def odd():
    return odd_rows()


@pytest.fixture(scope="module")
def docs(spark, odd):
    return spark.createDataFrame(wide(odd), WIDE).repartition(3)


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_query_equals_its_sql(spark, name):
    compare(spark, connect(SF), SF, queries.QUERIES[name], queries.ORACLES[name])


def test_suffix_dedup_on_odd_rows(docs, odd):
    raw = [(i, (t or "").encode()) for i, t in odd]
    count = collections.Counter(x[i : i + 200] for _, x in raw for i in range(len(x) - 199))
    want = []
    for i, x in raw:
        gone = np.zeros(len(x) + 1, bool)
        for j in range(len(x) - 199):
            if count[x[j : j + 200]] > 1:
                gone[j : j + 200] = True
        kept = bytes(np.frombuffer(x, np.uint8)[~gone[:-1]])
        want.append((i is None, i or 0, len(x), int(gone.sum()), hashlib.sha256(kept).hexdigest()))
    rows = suffix_dedup.remove_repeats(docs.sparkSession, docs, texts=True).collect()
    got = [(r.doc_id is None, r.doc_id or 0, r.n_bytes, r.n_removed, r.kept_sha256) for r in rows]
    assert sorted(got) == sorted(want)
    assert all(hashlib.sha256(bytes(r.kept)).hexdigest() == r.kept_sha256 and sum(s.end - s.start for s in r.spans) == r.n_removed for r in rows)


def test_rlz_factors_on_odd_rows(docs, odd):
    order = sorted(range(len(odd)), key=lambda k: (odd[k][0] is not None, odd[k][0] or 0))
    first, want = {}, []
    for k in order:
        i, w = odd[k][0], (odd[k][1] or "").split()
        for j in range(len(w) - 19):
            first.setdefault(tuple(w[j : j + 20]), (i, k, j))
    for k in order:
        i, w = odd[k][0], (odd[k][1] or "").split()
        gone, seen = [False] * len(w), set()
        for j in range(len(w) - 19):
            window = tuple(w[j : j + 20])
            if first[window][0] != i or window in seen:
                gone[j : j + 20] = [True] * 20
            seen.add(window)
        kept = " ".join(x for x, g in zip(w, gone, strict=True) if not g)
        want.append((i is None, i or 0, len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest()))
    rows = rlz_dedup.remove_copied(docs.sparkSession, docs, texts=True).collect()
    assert sorted((r.doc_id is None, r.doc_id or 0, r.n_words, r.n_removed, r.kept_sha256) for r in rows) == sorted(want)
    texts = collections.defaultdict(list)
    for i, t in odd:
        texts[i].append((t or "").split())
    checked = 0
    for r in rows:
        for f in r.factors:
            own = [w for w in texts[r.doc_id] if len(w) == r.n_words]
            assert any(w[f.start : f.end] == ref[f.ref_start : f.ref_start + f.end - f.start] for w in own for ref in texts[f.ref])
            checked += 1
    assert checked > 5


def test_rlz_parse_takes_the_farthest_factor():
    pack = lambda start, count: start << 26 | (count - 1) << 2
    found = (np.array([pack(0, 3), pack(2, 1), pack(3, 8), pack(30, 1)]), np.array([1, 2, 1, 1]), np.array([pack(10, 3), pack(0, 1), pack(13, 8), pack(0, 1)]))
    got = rlz_dedup.parse(found, 60, 20)
    assert [tuple(f) for f in got] == [(0, 30, 1, 10), (30, 50, 1, 0), (50, 60, None, None)]
    assert rlz_dedup.parse((np.array([], np.int64),) * 3, 4, 20) == [rlz_dedup.Factor(0, 4)]


def test_near_groups_on_odd_rows(docs, odd):
    got = collections.Counter((r.doc_id, r.n_shingles, r.component_id, r.kept) for r in minhash_dedup.near_groups(docs.sparkSession, docs, minhash_dedup.NearSpec(shingle=2)).collect())
    size = lambda t: len(set(zip(w, w[1:], strict=False)) or {tuple(w)} if (w := re.sub("[A-Z]", lambda m: m[0].lower(), t or "").split()) else ())
    want = collections.Counter()
    for i, t in odd:
        top = 7 if i in (7, 8, 14) else i
        want[i, size(t), top, top == i if i is not None else True] += 1
    assert got == want


def test_line_dedup_on_odd_rows(docs, odd):
    got = line_dedup.dedup_lines(docs)
    assert got.columns == docs.columns and got.count() == len(odd)
    texts = collections.Counter((r.doc_id, r.text) for r in got.collect())
    assert texts == collections.Counter(odd)  # a single shared line is no chunk
    block = "first line\nsecond line"
    repeated = [(None, block), (None, block + "\nown"), (1, block), (1, block), (2, "x\n" + block + "\ny"), (3, None)]
    out = collections.Counter((r.doc_id, r.text) for r in line_dedup.dedup_lines(docs.sparkSession.createDataFrame(wide(repeated), WIDE)).collect())
    assert sum(n for (i, t), n in out.items() if t and "first line\nsecond line" in t) == 1 and out[3, None] == 1 and out[2, "x\ny"] == 1


def test_quality_rules_both_ways_of_meeting_labels(spark, docs, odd):
    labels = spark.createDataFrame([(5, 1), (7, 1), (7, 1), (8, 0), (None, 1), (12, None)], "doc_id long, quality int")
    one = quality_rules.judge(docs, labels).collect()
    two = quality_rules.judge(docs, labels, quality_rules.RuleSpec(broadcast_labels=0)).collect()
    key = lambda r: (r.doc_id is None, r.doc_id or 0, r.n_words, r.score)
    assert sorted(map(key, one)) == sorted(map(key, two)) and len(one) == len(odd)
    assert all(r.base_failed and not r.kept for r in one if r.n_words < 50)
    kept = quality_rules.keep(docs, labels)
    assert kept.columns == docs.columns and kept.count() == sum(r.kept for r in one)


def test_classifier_learns_quality_and_never_from_held_out_labels(spark):
    sf = "/root/testdata/sf0.01"
    table, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    rows = {r.doc_id: r for r in quality_classifier.classify(table, labels).collect()}
    held = lambda i: zlib.crc32(str(i).encode()) % 3 == 1
    assert all(r.held_out == held(i) and r.predicted == int(r.score >= 0.5) and 0 <= r.score <= 1 for i, r in rows.items())
    told = [(r.quality, rows[r.doc_id].predicted) for r in labels.collect() if held(r.doc_id) and r.doc_id in rows]
    assert sum(a == b for a, b in told) / len(told) >= 0.95 and {a for a, _ in told} == {0, 1}
    wrong = labels.withColumn("quality", F.when(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, 1 - F.col("quality")).otherwise(F.col("quality")))
    stripped = table.select("doc_id", "text").withColumn("source", F.lit("x"))
    assert {r.doc_id: r.score for r in quality_classifier.classify(stripped, wrong).collect()} == {i: r.score for i, r in rows.items()}
    few = quality_classifier.classify(table, labels, quality_classifier.NbSvmSpec(most_features=20_000))
    assert few.count() == len(rows)


def test_classifier_on_odd_rows(spark, docs, odd):
    labels = spark.createDataFrame([(5, 1), (7, 0), (7, 1), (None, 1), (12, None), (8, 1), (6, 0), (14, 1)], "doc_id long, quality int")
    assert quality_classifier.classify(docs, labels).count() == len(odd)
    assert {r.score for r in quality_classifier.classify(docs, labels.limit(0)).collect()} == {0.5}


def brute_leaks(texts, items, window=8, literals=4, share=0.5, enough=10):
    """Templates, windows, slots and verdicts in plain Python."""
    units = "|".join(sorted(map(re.escape, decontaminate.UNITS.split()), key=len, reverse=True))

    def words(text):
        t = regex.sub("[\x01-\x03]", "", text or "")
        t = regex.sub(r"(?<![\p{L}\p{N}])([0-9](?:[0-9.,]*[0-9])?)", "\x02\\1", t)
        t = regex.sub(r"(?<=[^.!?:\s][ ])(\p{Lu}[\p{L}\p{N}]*)", "\x01\\1", t)
        t = regex.sub(rf"(\x02[0-9.,]*[0-9]) ?({units})(?![\p{{L}}\p{{N}}])", "\\1 \x03\\2", t)
        return [x for x in re.split(r"[ \t\n\x0b\f\r]+", regex.sub(r"[^\p{L}\p{N}\s\x01-\x03%€$]+", "", t).lower()) if x]

    marked = lambda x: x[0] in "\x01\x02\x03"
    plain = lambda values: [x[0] if marked(x) else x for x in values]
    by_key = collections.defaultdict(list)
    totals = {}
    distinct = {}
    for i, t in items:
        distinct[t or ""] = min(i, distinct.get(t or "", i))
    for t, i in distinct.items():
        forms = [(0, words(t))] + ([(1, words(t and "\x00" + t.lstrip()))] if regex.match(r"\s*\p{Lu}", t) else [])
        told, every = set(), set()
        for led, own in forms:
            if led:
                own = ["\x01" + own[0].lstrip("\x00")] + own[1:] if own else own
            size = min(len(own), window)
            if not size:
                continue
            for at in range(len(own) - size + 1 if not led else 1):
                part = own[at : at + size]
                bare = sum(not marked(x) for x in part) < min(literals, size)
                every.add(at)
                if not bare:
                    told.add(at)
                by_key[size, tuple(part if bare else plain(part))].append((i, at, bare, part))
        totals[i] = (len(every), len(told))
    sizes = {s for s, _ in by_key}
    out = []
    for text in texts:
        own, diagonals = words(text), collections.defaultdict(list)
        for size in sizes:
            for at in range(len(own) - size + 1):
                part = own[at : at + size]
                bare = sum(not marked(x) for x in part) < min(literals, size)
                for i, place, other_bare, asked in by_key.get((size, tuple(part if bare else plain(part))), ()):
                    if bare == other_bare:
                        diagonals[i, at - place].append((place, bare, asked == part, [(a, b) for a, b in zip(asked, part, strict=True) if marked(a)]))
        held = collections.defaultdict(set)
        for (i, _), windows in diagonals.items():
            slots = {s for w in windows for s in w[3]}
            asked, names = collections.Counter(a for a, _ in slots), collections.Counter(b for a, b in slots if a[0] == "\x01")
            for place, bare, same, own_slots in windows:
                if same or not any(asked[a] > 1 or names[b] > 1 for a, b in own_slots):
                    held[i].add((place, bare))
        found = {}
        for i, places in held.items():
            n, told = len({p for p, _ in places}), len({p for p, bare in places if not bare})
            if n >= share * totals[i][0] or (told and told >= share * totals[i][1]) or n >= enough:
                found[i] = n
        out.append(found)
    return out


def test_leaks_agree_with_brute_force(spark):
    sf = "/root/testdata/sf0.01"
    table, bench = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet")
    rows = [(r.doc_id, r.text) for r in table.collect()]
    want = dict(zip([i for i, _ in rows], brute_leaks([t for _, t in rows], [(r.item_id, r.text) for r in bench.collect()]), strict=True))
    got = {r.doc_id: (r.contaminated, r.n_items, r.n_windows) for r in decontaminate.verdicts(table, bench).collect()}
    assert got == {i: (bool(f), len(f), max(f.values(), default=0)) for i, f in want.items()}
    assert sum(c for c, *_ in got.values()) > 10


def test_leaks_count_an_item_window_once_and_rows_apart(spark):
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    item = [word() for _ in range(100)]
    text = " ".join(item)
    half = len(item) // 3
    rows = [
        (1, " ".join([" ".join(item[20:28]), word()] * 10)),  # one window ten times
        (2, text),
        (None, f"{word()} {text}"),
        (None, " ".join(word() for _ in range(30))),
        (3, " ".join(item[:12])),
        (3, " ".join(item[12:24])),  # neither row of the id holds enough
        (4, " ".join(item[half : half + 60])),
        (5, None),
        (6, ""),
    ]
    bench = spark.createDataFrame([(1, text), (2, text), (None, text), (3, None)], "item_id long, text string")
    docs = spark.createDataFrame(wide(rows), WIDE)
    got = sorted((r.doc_id is None, r.doc_id or 0, r.contaminated) for r in decontaminate.verdicts(docs, bench).collect())
    assert got == sorted([(False, 1, False), (False, 2, True), (True, 0, True), (True, 0, False), (False, 3, False), (False, 3, False), (False, 4, True), (False, 5, False), (False, 6, False)])
    for spec in (decontaminate.LeakSpec(), decontaminate.LeakSpec(broadcast_rows=0, broadcast_windows=0)):
        kept = decontaminate.remove_leaks(docs, bench, spec)
        assert kept.columns == docs.columns and sorted((r.doc_id is None, r.doc_id or 0) for r in kept.collect()) == sorted([(False, 1), (True, 0), (False, 3), (False, 3), (False, 5), (False, 6)])


def test_secret_scan_on_findings_it_never_saw(spark):
    words, spec = secret_scan.word_list(P.path("byte_bpe_50k.tiktoken")), secret_scan.ForestSpec()
    model = secret_scan.train(secret_scan.recipe(spark, spec), spec, words)
    precision, recall = secret_scan.measure(model, secret_scan.recipe(spark, spec, 1_000_000), spec, words)
    assert precision > 0.97 and recall > 0.95
    long = "".join(random.Random(5).choice("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789") for _ in range(250))
    rows = [(1, f'token = "{long}"'), (2, "password=hunter2!Zq@9x"), (3, "password: 'q7!Lk#9z'"), (None, "the key to the city is in the museum"), (None, None), (4, ""), (5, "pwd=a!b"), (6, 'token = "9f86d081884c7d659a2feaa0c55ad015a3bf4f1b"'), (6, 'token = "9f86d081884c7d659a2feaa0c55ad015a3bf4f1b"')]
    got = [(r.doc_id, r.value, r.secret) for r in secret_scan.scan(spark, spark.createDataFrame(wide(rows), WIDE), words=words).collect()]
    assert (1, long, True) in got and (2, "hunter2!Zq@9x", True) in got and (3, "q7!Lk#9z", True) in got
    assert sum(i == 6 and s for i, _, s in got) == 2 and not any(i in (None, 4, 5) for i, *_ in got)


def test_token_files_keep_odd_rows_and_ids(spark, docs, odd):
    name, path = P.path("byte_bpe_50k.json"), Stages(spark, "odd-ids").root + "/f"
    tokenizer = Tokenizer.from_file(name)
    token_files.write_ids(docs, path, name, block=300, group=1000)
    assert spark.read.parquet(path).count() > 5
    rows = token_files.read_ids(spark, path, ids=True).collect()
    own = lambda t: np.array([*tokenizer.encode(t or "", add_special_tokens=False).ids, 2], "<u4").tobytes()
    assert collections.Counter((r.doc_id, bytes(r.ids)) for r in rows) == collections.Counter((i, own(t)) for i, t in odd)
    rows.sort(key=lambda r: r.start)
    assert [r.start for r in rows] == [0, *np.cumsum([r.n_tokens for r in rows])[:-1].tolist()]
    order = [(r.doc_id is not None, r.doc_id or 0) for r in rows]
    assert order == sorted(order) and all(zlib.crc32(bytes(r.ids)) == r.ids_crc32 and len(r.ids) == 4 * r.n_tokens for r in rows)
    empty = Stages(spark, "no-ids").root + "/f"
    token_files.write_ids(docs.limit(0), empty, name)
    assert token_files.read_ids(spark, empty).count() == 0


def test_bpe_on_odd_rows(docs, odd):
    path = P.path("byte_bpe_50k.tiktoken")
    true = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=bpe.Bpe(path, P.PATTERN).ranks, special_tokens={})
    got = collections.Counter((r.doc_id, tuple(r.ids), bytes(r.decoded)) for r in bpe.round_trip(docs, path, P.PATTERN, with_ids=True).collect())
    assert got == collections.Counter((i, tuple(true.encode_ordinary(t or "")), (t or "").encode()) for i, t in odd)
    assert bpe.round_trip(docs.limit(0), path, P.PATTERN).count() == 0


# The pipeline


def near_brute(rows, size=5):
    """The least doc_id of each group of texts that share 80 % of their word runs."""
    sets = {}
    for i, t in rows:
        w = re.sub("[A-Z]", lambda m: m[0].lower(), t or "").split()
        sets[i] = {tuple(w[k : k + size]) for k in range(len(w) - size + 1)} or ({tuple(w)} if w else set())
    top = {i: i for i in sets}

    def find(i):
        while top[i] != i:
            i = top[i]
        return i

    holders = collections.defaultdict(list)
    for i, s in sets.items():
        for g in s:
            holders[g].append(i)
    shared = collections.Counter((a, b) for h in holders.values() for a in h for b in h if a < b)
    for (a, b), n in shared.items():
        if 100 * n >= 80 * (len(sets[a]) + len(sets[b]) - n):
            x, y = sorted((find(a), find(b)))
            top[y] = x
    return {i for i in sets if find(i) == i}


def test_pipeline_stage_by_stage(spark):
    """Every stage on what the one before kept: the rows its own brute force (or the operator held against SQL) keeps."""
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "line_dedup", "near_dedup", "decontamination", "byte_bpe"]
    stage = dict(corpus_pipeline.STAGES)
    stages = Stages(spark, "stagewise")
    table = spark.read.parquet(f"{SF}/documents.parquet").withColumn("key", F.lit("x"))
    con = connect(SF)
    one = stages.write(stage["quality_rules"](spark, table, SF), "one")
    assert {r.doc_id for r in one.collect()} == {r[0] for r in con.execute(f"SELECT doc_id FROM ({queries.ORACLES['op2_quality_rules']}) WHERE kept").fetchall()}
    two = stages.write(stage["line_dedup"](spark, one, SF), "two")
    con.register("kept", one.select("doc_id", "text").toPandas())
    lines = {r[0]: r[1] for r in con.execute(queries.ORACLES["op6_line_dedup"].replace("FROM documents", "FROM kept").replace("SELECT doc_id, CAST(len(ls)", "SELECT doc_id, CAST(len(ls)")).fetchdf()[["doc_id", "kept_sha256"]].itertuples(index=False)}
    assert {r.doc_id: hashlib.sha256((r.text or "").encode()).hexdigest() for r in two.collect()} == lines
    three = stages.write(stage["near_dedup"](spark, two, SF), "three")
    assert {r.doc_id for r in three.collect()} == near_brute([(r.doc_id, r.text) for r in two.collect()])
    four = stages.write(stage["decontamination"](spark, three, SF), "four")
    rows = [(r.doc_id, r.text) for r in three.collect()]
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    assert {r.doc_id for r in four.collect()} == {i for (i, _), found in zip(rows, brute_leaks([t for _, t in rows], items), strict=True) if not found}
    assert one.columns == two.columns == three.columns == four.columns == table.columns
    five = {r.doc_id: r.ids_sha256 for r in stage["byte_bpe"](spark, four, SF).collect()}
    true = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=bpe.Bpe(P.path("byte_bpe_50k.tiktoken"), P.PATTERN).ranks, special_tokens={})
    assert five == {r.doc_id: hashlib.sha256(" ".join(map(str, true.encode_ordinary(r.text or ""))).encode()).hexdigest() for r in four.collect()}
    assert {r.doc_id for r in corpus_pipeline.run(spark, SF).collect()} == set(five)


def test_pipeline_stages_on_odd_rows(spark, docs, odd):
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SF)
        assert name == "byte_bpe" or out.columns == docs.columns
        n = out.count()
        assert n <= len(odd) and (name not in ("line_dedup", "byte_bpe") or n == len(odd))
        assert stage(spark, docs.limit(0), SF).count() == 0
    ids = collections.Counter(r.doc_id for r in dict(corpus_pipeline.STAGES)["near_dedup"](spark, docs, SF).collect())
    assert ids == collections.Counter(i for i, _ in odd if i not in (8, 14))
