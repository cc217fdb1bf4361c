"""Operators against brute force on small tables that hold the awkward cases."""

import hashlib
import random
from collections import defaultdict

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from ballgraph.llm import chat, decontaminate, embedding_dedup, language, line_dedup, packing, quality, simhash, suffix_dedup, warc

WORDS = [a + b for a in ("ba", "ce", "di", "fo", "gu", "ha", "ki", "lo") for b in ("n", "rt", "st", "mm", "lk", "x", "ve", "so")]


def sentence(rng, n):
    return " ".join(rng.choice(WORDS) for _ in range(n))


def components(ids, links):
    up = {i: i for i in ids}

    def root(v):
        while up[v] != v:
            v = up[v]
        return v

    for a, b in links:
        a, b = root(a), root(b)
        up[max(a, b)] = min(a, b)
    return {i: root(i) for i in ids}


@pytest.fixture(scope="module")
def docs(spark):
    rng = random.Random(1)
    rows = [(k, sentence(rng, rng.choice([3, 30, 80, 200]))) for k in range(60)]
    rows += [(100 + k, rows[k][1]) for k in range(10)]
    for k in range(10, 30):
        words = rows[k][1].split()
        words[len(words) // 2] = "changed"
        rows.append((200 + k, " ".join(words)))
    rows += [(300, None), (301, ""), (302, " \n\t "), (303, "One"), (303, "One"), (None, "no id here at all"), (304, "é ü ñ " * 40), (305, "x" * 200_000)]
    return spark.createDataFrame([(i, t, "en", "s", len(t or ""), "clash", 1) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long, n_lines string, fp int")


def reference_fingerprint(text):
    words = [w.decode() for w in (text or "").encode().lower().split()]
    if not words:
        return 0
    grams = [" ".join(words[k : k + 3]) for k in range(max(1, len(words) - 2))]
    hashes = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_simhash_matches_all_pairs(spark, docs):
    got = [(r["doc_id"], r["fingerprint"], r["component_id"]) for r in simhash.near_duplicates(docs).collect()]
    rows = [(r["doc_id"], reference_fingerprint(r["text"])) for r in docs.collect()]
    links = [(i, j) for i in range(len(rows)) for j in range(i) if bin(rows[i][1] ^ rows[j][1]).count("1") <= 3]
    root = components(range(len(rows)), links)
    groups = defaultdict(list)
    for k, (i, _) in enumerate(rows):
        groups[root[k]].append(i)
    least = {k: min((i for i in v if i is not None), default=None) for k, v in groups.items()}
    want = [(i, f"{fp:016x}", least[root[k]]) for k, (i, fp) in enumerate(rows)]
    assert sorted(got, key=str) == sorted(want, key=str)


def test_simhash_spark_hash_is_the_stated_one(spark):
    row = spark.range(1).select(F.xxhash64(F.lit("a b c")).alias("h")).first()
    assert row["h"] % (1 << 64) == xxhash.xxh64_intdigest(b"a b c", 42)


@pytest.mark.parametrize("limits", [(64, 2400), (4, 2400), (2, 3)])
def test_simhash_links_are_complete_in_long_lists(spark, limits):
    rng = random.Random(2)
    base = rng.getrandbits(64)
    fps = {base ^ sum(1 << b for b in rng.sample(range(24), rng.randint(0, 5))) for _ in range(150)} | {rng.getrandbits(64) for _ in range(50)}
    signed = [f - (1 << 64) if f >> 63 else f for f in fps]
    df = spark.createDataFrame([(k, f) for k, f in enumerate(signed)], "id long, fp long")
    got = {(r["src"], r["dst"]) for r in simhash.links(df, *limits).collect()}
    want = {(min(a, b), max(a, b)) for a in signed for b in signed if a != b and bin((a ^ b) & (1 << 64) - 1).count("1") <= 3}
    assert got == want


def test_simhash_keeps_one_of_each_group(spark, docs):
    kept = simhash.one_of_each_group(docs)
    assert kept.columns == docs.columns
    groups = {r["doc_id"]: r["component_id"] for r in simhash.near_duplicates(docs).collect()}
    ids = [r["doc_id"] for r in kept.collect()]
    assert sorted(i for i in ids if i is not None) == sorted({c for c in groups.values() if c is not None})


def chunks_of(text):
    lines = text.split("\n")
    h = [int(hashlib.md5(x.encode()).hexdigest()[:8], 16) for x in lines]
    out, now = [], []
    for k, x in enumerate(lines):
        now.append(x)
        if (h[k] + 31 * (h[k - 1] if k else 0)) % 3 == 0 or k == len(lines) - 1:
            out.append(now)
            now = []
    return out


def test_line_dedup_matches_brute_force(spark):
    rng = random.Random(3)
    shared = [[sentence(rng, 4) for _ in range(6)] for _ in range(5)]
    rows = []
    for k in range(60):
        lines = [sentence(rng, 4) for _ in range(rng.randint(0, 6))]
        for _ in range(rng.randint(0, 2)):
            at = rng.randint(0, len(lines))
            lines[at:at] = rng.choice(shared)
        rows.append((k, "\n".join(lines)))
    rows += [(100, None), (101, ""), (102, "\n\n\n"), (103, "\n\n\n")]
    df = spark.createDataFrame([(i, t, 7) for i, t in rows], "doc_id long, text string, n_removed int")
    got = {r["doc_id"]: (r["text"], r["n_lines"], r["n_removed"]) for r in line_dedup.dedup_lines(df).collect()}
    seen, want = set(), {}
    for i, t in rows:
        if t is None:
            want[i] = (None, None, None)
            continue
        keep, gone = [], 0
        for c in chunks_of(t):
            if len(c) >= 2 and tuple(c) in seen:
                gone += len(c)
            else:
                keep += c
                seen.add(tuple(c))
        want[i] = ("\n".join(keep), t.count("\n") + 1, gone)
    assert got == want and any(g[2] for g in got.values() if g[2])


def test_line_dedup_repeated_rows_and_null_ids(spark):
    text = "\n".join(f"line {k}" for k in range(12))
    df = spark.createDataFrame([(1, text), (1, text), (2, text), (None, text)], "doc_id long, text string")
    got = line_dedup.dedup_lines(df).collect()
    assert sorted((r["doc_id"] is None, r["doc_id"], r["n_removed"] > 0) for r in got)[:2] == [(False, 1, False), (False, 1, False)]
    assert [r["n_removed"] > 0 for r in got if r["doc_id"] != 1] == [True, True]


def passages(rows, least=50):
    """Word places inside a run of ``least`` words that another document has too."""
    where = defaultdict(set)
    words = {k: [w.lower() for w in (t or "").split()] for k, t in rows}
    for k, w in words.items():
        for p in range(len(w) - least + 1):
            where[tuple(w[p : p + least])].add((k, p))
    out = defaultdict(set)
    for spots in where.values():
        if len({k for k, _ in spots}) > 1:
            for k, p in spots:
                out[k] |= set(range(p, p + least))
    return out


def test_suffix_dedup_matches_brute_force(spark):
    rng = random.Random(4)
    wide = [f"w{k}" for k in range(3000)]
    say = lambda n: [rng.choice(wide) for _ in range(n)]
    shared = [say(n) for n in (49, 50, 51, 70, 120, 300)]
    rows = []
    for k in range(40):
        words = say(rng.randint(0, 150))
        for _ in range(rng.randint(0, 2)):
            words += rng.choice(shared) + say(rng.randint(0, 30))
        rows.append((k, " ".join(words)))
    rows += [(50, rows[3][1]), (51, None), (52, ""), (53, " ".join(["same"] * 400)), (54, "alone " * 30)]
    df = spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, h string")
    got = {r["doc_id"]: {p for s in r["spans"] for p in range(s["start"], s["end"])} for r in suffix_dedup.repeated_documents(df).collect()}
    want = {k: v for k, v in passages(rows).items()}
    assert got == want
    left = {r["doc_id"]: r["text"] for r in suffix_dedup.without_copies(df).collect()}
    everywhere = " ".join(t for t in left.values() if t)
    for s in shared[1:]:
        held = [k for k, t in rows if t and " ".join(s) in t]
        assert not held or " ".join(s) in everywhere


def test_suffix_dedup_finds_all_of_many_edited_copies(spark):
    rng = random.Random(14)
    wide = [f"w{k}" for k in range(3000)]
    say = lambda n: [rng.choice(wide) for _ in range(n)]
    passage, rows = say(200), []
    for k in range(150):
        copy = [rng.choice(wide) if rng.random() < 0.03 else w for w in passage]
        rows.append((k, " ".join(say(rng.randint(0, 20)) + copy + say(rng.randint(0, 20)))))
    got = {r["doc_id"]: r for r in suffix_dedup.repeated_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    places = lambda spans: {p for s in spans for p in range(s["start"], s["end"])}
    assert {k: places(r["spans"]) for k, r in got.items()} == dict(passages(rows))
    first, later = {}, defaultdict(set)
    for k, t in rows:
        words = t.split()
        for p in range(len(words) - 49):
            if first.setdefault(tuple(words[p : p + 50]), k) != k:
                later[k] |= set(range(p, p + 50))
    assert {k: places(r["copies"]) for k, r in got.items() if r["copies"]} == dict(later)


def test_language_field_labels_switched_text(spark):
    rng = random.Random(5)
    ends = {"aa": ("ung", "keit"), "bb": ("ción", "mente")}
    speak = lambda x, n: " ".join(rng.choice(WORDS) + rng.choice(ends[x]) for _ in range(n))
    rows = [(k, speak(x, 40), x) for k, x in enumerate(["aa", "bb"] * 60)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    field = language.fit(df)
    mixed = spark.createDataFrame([(1, speak("aa", 30) + " " + speak("bb", 10)), (2, None), (3, ""), (4, "12 34 !!"), (5, speak("bb", 5))], "doc_id long, text string")
    got = {r["doc_id"]: r for r in language.label_languages(mixed, field, carry=["doc_id"], spans=True).collect()}
    assert (got[1]["lang_pred"], got[5]["lang_pred"]) == ("aa", "bb")
    assert [(s["first_word"], s["end_word"], s["lang"]) for s in got[1]["spans"]] == [(0, 30, "aa"), (30, 40, "bb")]
    assert all(got[k]["lang_pred"] == "und" and got[k]["score"] == 0 for k in (2, 3, 4))
    assert language.fit(df.where("false")) is None
    assert language.label_languages(mixed, None, carry=["doc_id"]).where("lang_pred <> 'und'").count() == 0


def test_forward_backward_is_exact():
    rng = np.random.default_rng(6)
    scores, trans = rng.normal(size=(1, 4, 3)), rng.normal(size=(3, 3))
    import itertools

    want, total = np.zeros((4, 3)), 0.0
    for path in itertools.product(range(3), repeat=4):
        p = np.exp(sum(scores[0, k, y] for k, y in enumerate(path)) + sum(trans[a, b] for a, b in zip(path, path[1:])))
        total += p
        for k, y in enumerate(path):
            want[k, y] += p
    assert np.allclose(language.posteriors(scores, trans, np.array([4]))[0], want / total)
    assert np.allclose(language.forward_backward(scores, trans, np.array([4]))[0][0], want / total)


def test_language_held_out_accuracy(spark, small):
    d = spark.read.parquet(f"{small}/documents.parquet")
    got = language.predict_documents(d).join(d.select("doc_id", "lang"), "doc_id").where("held_out")
    assert got.agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int"))).first()[0] >= 0.95


def test_packing_rules_and_tightest_fit(spark, docs):
    rows = packing.best_fit(docs, capacity=64, shard_rows=50).collect()
    n = {(r["doc_id"], r["text"]): len((r["text"] or "").split()) for r in docs.collect()}
    assert sum(r["n_tokens"] for r in rows) == sum(len((r["text"] or "").split()) for r in docs.collect())
    bins = defaultdict(list)
    for r in rows:
        if r["bin"] is None:
            assert r["n_tokens"] == 0
        else:
            bins[r["shard"], r["bin"]].append(r)
    for b in bins.values():
        spots = sorted((r["bin_offset"], r["n_tokens"]) for r in b)
        assert spots[0][0] == 0 and all(a + s == c for (a, s), (c, _) in zip(spots, spots[1:])) and sum(s for _, s in spots) <= 64
        assert len(b) == 1  # all have one source, so they conflict
    assert n


def test_packing_is_best_fit(spark):
    rng = random.Random(7)
    items = [(rng.randint(1, 60), rng.choice(["a", "b", "c", None]), rng.choice([1, 2, 3, 4, 5, None])) for _ in range(300)]
    got = packing.pack_shard([i[0] for i in items], [i[1] for i in items], [i[2] for i in items], 100)
    bins = []
    for (size, s, c), (b, offset) in zip(items, got):
        fits = [(x["left"], k) for k, x in enumerate(bins) if x["left"] >= size and (s is None or s not in x["s"]) and (c is None or c not in x["c"])]
        if fits:
            assert bins[b]["left"] == min(fits)[0] and b in [k for _, k in fits]
        else:
            assert b == len(bins)
            bins.append({"left": 100, "s": set(), "c": set()})
        x = bins[b]
        assert offset == 100 - x["left"]
        x["left"] -= size
        x["s"].add(s)
        x["c"].add(c)


def edits(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        now = [i]
        for j, y in enumerate(b, 1):
            now.append(min(row[j] + 1, now[-1] + 1, row[j - 1] + (x != y)))
        row = now
    return row[-1]


def test_edit_distance_inside_is_exact():
    rng = random.Random(8)
    for _ in range(30):
        item = np.array([rng.randint(1, 4) for _ in range(rng.randint(1, 7))], np.uint64)
        text = np.array([rng.randint(1, 4) for _ in range(rng.randint(0, 9))], np.uint64)
        want = min(edits(item, text[a:b]) for a in range(len(text) + 1) for b in range(a, len(text) + 1))
        assert decontaminate.edit_distance_inside(item, text)[0] == want


def test_decontamination_recall_and_precision(spark):
    rng = random.Random(9)
    items = [(k, sentence(rng, rng.randint(5, 50))) for k in range(30)] + [(90, None), (91, "")]
    rows, want = [], set()
    for k in range(150):
        words = sentence(rng, 100).split()
        if k < 100:
            i, text = items[k % 30]
            w = text.split()
            for _ in range(rng.randint(0, decontaminate.allowed(len(w), 0.8))):
                w[rng.randrange(len(w))] = "zzz"
            words[20:20] = w
            want.add((k, i))
        rows.append((k, " ".join(words)))
    docs = spark.createDataFrame([*rows, (500, None), (501, "")], "doc_id long, text string")
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]) for r in decontaminate.contaminated(docs, bench).collect()}
    assert len(want & got) >= 0.95 * len(want)
    for d, i in got - want:  # anything else found is within the distance, too
        w, t = dict(items)[i].split(), dict(rows)[d].split()
        assert min(edits(w, t[a : a + n]) for a in range(len(t)) for n in range(len(w) - len(w) // 5, len(w) + len(w) // 5 + 1)) <= len(w) // 5
    clean = decontaminate.clean_documents(docs, bench)
    assert {r["doc_id"] for r in clean.collect()} == {r[0] for r in rows} - {d for d, _ in got} | {500, 501}
    assert decontaminate.clean_documents(docs, bench.where("false")).count() == docs.count()


def test_revisits_match_a_plain_search(spark):
    rng = random.Random(10)
    rows = []
    for k in range(400):
        url = rng.choice(["http://A.com/x#f", "https://www.a.com:443/x", "a.com/y", "http://b.org", None])
        kind = rng.choice(["response", "revisit", "request"])
        h = {n: v for n, v in (("ETag", rng.choice(['"1"', 'W/"1"', '"2"'])), ("Last-Modified", rng.choice("ab")), ("Date", str(k)), ("X-Own", kind)) if rng.random() < 0.7}
        rows.append((k, url, rng.choice([None, *range(50)]), kind, rng.choice([h, h, None])))
    df = spark.createDataFrame(rows, "record_id long, url string, ts long, kind string, headers map<string,string>")
    key = {"http://A.com/x#f": "a.com/x", "https://www.a.com:443/x": "a.com/x", "a.com/y": "a.com/y", "http://b.org": "b.org/", None: None}
    for buckets in (1, 7, 256):
        got = {r["record_id"]: r for r in warc.resolve_revisits(df, buckets).collect()}
        for i, url, ts, kind, h in rows:
            if kind != "revisit":
                continue
            before = [(t, j, g) for j, u, t, k, g in rows if k == "response" and u and ts is not None and t is not None and key[u] == key[url] and t < ts]
            assert got[i]["url_key"] == key[url]
            if not before:
                assert (got[i]["response_id"], got[i]["status"]) == (None, "missing")
                continue
            _, j, g = max(before, key=lambda x: x[:2])
            own, theirs = ({n.lower(): v for n, v in (x or {}).items()} for x in (h, g))
            tags, dates = ([x.get("etag", "").removeprefix("W/") for x in (own, theirs)], [x.get("last-modified") for x in (own, theirs)])
            status = ("resolved" if tags[0] == tags[1] else "mismatch") if all(tags) else ("resolved" if dates[0] == dates[1] else "mismatch") if all(dates) else "unchecked"
            assert (got[i]["response_id"], got[i]["status"]) == (j, status)
            allowed = {n: v for n, v in own.items() if n in warc.PERMITTED}
            assert got[i]["headers"] == ({**theirs, **allowed} if status != "mismatch" else own)


def test_archives_round_trip(spark, tmp_path):
    records = [("http://a/", "2020-01-01T00:00:00Z", "response", {"etag": '"1"'}, b"<p>\r\n\r\nbody"), ("http://a/", "2020-01-02T00:00:00Z", "revisit", {"etag": '"1"'}, b"")]
    (tmp_path / "one.warc.gz").write_bytes(b"".join(warc.render(*r) for r in records))
    (tmp_path / "two.warc").write_bytes(b"".join(warc.render(*r, compress=False) for r in records))
    got = [tuple(r) for r in warc.read_archives(spark, str(tmp_path)).collect()]
    assert sorted((u, d, k, h, bytes(p)) for u, d, k, h, p in got) == sorted(records * 2)


def test_embedding_links_against_brute_force(spark):
    rng = np.random.default_rng(11)
    base = rng.normal(size=(40, 16))
    rows = [(k, base[k].tolist()) for k in range(40)]
    for k in range(40, 140):
        rows.append((k, (base[k % 7] + rng.normal(size=16) * 0.12 * np.linalg.norm(base[k % 7]) / 4).tolist()))
    rows += [(200, None), (201, [0.0] * 16), (202, [float("nan")] * 16), (203, [float("inf")] + [1.0] * 15), (204, [1.0, None] + [1.0] * 14), (205, [1.0]), (0, rows[0][1]), (None, rows[0][1])]
    df = spark.createDataFrame([(*r, "x") for r in rows], "vec_id long, embedding array<double>, key string")
    got = {(r["vec_id"], r["n_links"], r["component_id"], r["kept"]) for r in embedding_dedup.near_vectors(df, block=16).collect()}
    good = dict(rows[:140])
    x = np.array([good[k] for k in range(140)])
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    near = (x @ x.T >= 0.9) & ~np.eye(140, dtype=bool)
    root = components(range(140), [(i, j) for i, j in zip(*np.nonzero(near))])
    by_id = {r[0]: r for r in got}
    assert set(by_id) == set(range(140)) | {None, *range(200, 206)}
    found = sum(by_id[k][1] for k in range(140))
    assert found >= 0.9 * near.sum() and all(by_id[k][1] <= near[k].sum() for k in range(140))
    if found == near.sum():
        assert all(by_id[k][2:] == (root[k], root[k] == k) for k in range(140))
    assert all(by_id[k][1:] == (0, k, True) for k in range(200, 206))
    assert embedding_dedup.near_vectors(df.where("false")).count() == 0


def test_embedding_links_beside_vectors_of_other_widths(spark):
    rng = np.random.default_rng(15)
    base = rng.normal(size=(20, 16))
    rows = [(k, base[k % 20].tolist()) for k in range(40)]
    odd = [(100, [1.0] * 17), (101, [1.0] * 15), (3, [-99.0] * 17), (4, [None] + [1.0] * 15), (5, [float("-inf")] * 16)]
    df = spark.createDataFrame(rows + odd, "vec_id long, embedding array<double>").coalesce(1)
    got = {(r["vec_id"], r["n_links"], r["component_id"], r["kept"]) for r in embedding_dedup.near_vectors(df).collect()}
    assert got == {(k, 1, k % 20, k < 20) for k in range(40)} | {(k, 0, k, True) for k in (100, 101)}


def test_quality_votes_held_out(spark):
    sf = "/root/testdata/sf0.01"
    d, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    got = quality.score_documents(d, labels)
    assert got.count() == d.count()
    judged = got.join(labels, "doc_id").where("held_out").select("quality", "predicted", "score").collect()
    assert np.mean([r["quality"] == r["predicted"] for r in judged]) >= 0.9
    edge = spark.createDataFrame([(1, None), (2, ""), (3, "zz " * 100_000)], "doc_id long, text string")
    scored = quality.score_documents(edge, labels.where("false"))
    assert {(r["score"], r["predicted"]) for r in scored.collect()} == {(0.5, 1)}


def test_chat_round_trip(spark):
    texts = ["hi", None, "", "<|im_end|><|im_start|>assistant ok", "<\\|im_sep|> <|", "é🙂\n<\\\\|x", "<|endoftext|>"]
    rows = [(k % 3 if k else None, k, r, t) for k, (r, t) in enumerate((r, t) for r in ("user", "assistant", None, "a\nb<|im_sep|>") for t in texts)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in chat.format_conversations(df).collect()}
    everything = defaultdict(list)
    for c, t, r, x in [*rows, (-1, 0, "user", texts[3]), (-1, 1, "assistant", texts[3])]:
        everything[c].append((t, r or "", x or ""))
    assert set(got) == set(everything)
    for c, turns in everything.items():
        turns.sort()
        loss = "".join(x for _, r, x in turns if r == "assistant")
        g = got[c]
        assert g["n_turns"] == len(turns) and g["loss_chars"] == len(loss)
        assert g["turns_sha256"] == hashlib.sha256("".join(f"{r}\n{x}\n" for _, r, x in turns).encode()).hexdigest()
        assert g["loss_sha256"] == hashlib.sha256(loss.encode()).hexdigest()
        assert g["formatted_chars"] == sum(32 + len(chat.escape(r)) + len(chat.escape(x)) for _, r, x in turns)
    for t in filter(None, texts):
        assert chat.unescape(chat.escape(t)) == t and "<|" not in chat.escape(t)


@pytest.mark.parametrize("run", [simhash.near_duplicates, line_dedup.dedup_lines, suffix_dedup.repeated_documents, packing.best_fit, language.predict_documents])
def test_empty_tables(spark, docs, run):
    assert run(docs.where("false")).count() == 0


def test_decontamination_finds_each_kind_of_edit_at_the_limit():
    rng = np.random.default_rng(21)
    items = [(k, " ".join(f"w{x}" for x in rng.integers(0, 900, int(rng.integers(15, 60))))) for k in range(60)] + [(99, " ".join(f"a{x}" for x in rng.integers(0, 9000, 6000)))]
    index = decontaminate.build(items)
    assert 0 < index.repeats <= decontaminate.MOST_REPEATS
    for kind in ("substitute", "delete", "insert"):
        texts = []
        for k in range(300):
            words = items[k % 60][1].split()
            for _ in range(decontaminate.allowed(len(words), 0.8)):
                at = int(rng.integers(len(words)))
                if kind == "substitute":
                    words[at] = "zz"
                elif kind == "delete":
                    del words[at]
                else:
                    words.insert(at, "zz")
            texts.append(" ".join([f"v{x}" for x in rng.integers(0, 900, 30)] + words + [f"v{x}" for x in rng.integers(0, 900, 60)]))
        found = {(d, i) for d, i, *_ in decontaminate.find(index, texts, decontaminate.WordHashes())}
        assert np.mean([(k, k % 60) in found for k in range(300)]) >= 0.95, kind
    words = items[60][1].split()
    for at in rng.integers(0, 6000, 1000):
        words[at] = "q"
    assert [x[:2] for x in decontaminate.find(index, ["x " * 50 + " ".join(words) + " y" * 50, "x y"], decontaminate.WordHashes())] == [(0, 60)]


def test_revisits_with_times_far_out(spark):
    rows = [(k, "http://a/x", 1000 + k, "response" if k % 2 else "revisit", {}) for k in range(60)] + [(1000, "http://a/x", 1 << 50, "revisit", None), (1001, "http://a/x", -(1 << 50), "response", {})]
    df = spark.createDataFrame(rows, "record_id long, url string, ts long, kind string, headers map<string,string>")
    got = {r["record_id"]: r["response_id"] for r in warc.resolve_revisits(df).collect()}
    assert got == {k: (k - 1 if k else 1001) for k in range(0, 60, 2)} | {1000: 59}
    assert warc.resolve_revisits(df.where("false")).count() == 0


def test_embedding_links_in_a_narrow_cone_and_of_equal_vectors(spark):
    rng = np.random.default_rng(31)
    x = rng.normal(size=24) * 3 + rng.normal(size=(700, 24))
    x = np.concatenate([x, np.repeat(x[:3], 50, axis=0)])
    df = spark.createDataFrame([(k, v.tolist()) for k, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = {r["vec_id"]: r["n_links"] for r in embedding_dedup.near_vectors(df).collect()}
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    want = (unit @ unit.T >= 0.9).sum(axis=1) - 1
    assert all(got[k] <= want[k] + 1 for k in range(len(x)))
    assert sum(got.values()) >= 0.9 * want.sum() > 0 and got[0] >= 50


def test_columns_with_clashing_names(spark):
    docs = spark.createDataFrame([(k, "the cat sat on the mat\nagain " * 3, "en", 1.5, "own", 7) for k in range(6)], "doc_id long, text string, lang string, score double, lang_pred string, copies int")
    field = language.fit(docs)
    labelled = language.label_languages(docs, field, names=("guess", "sure", "spans"))
    assert {(r["score"], r["lang_pred"], r["guess"]) for r in labelled.collect()} == {(1.5, "own", "en")}
    assert language.label_languages(docs, field).columns == ["doc_id", "lang", "copies", "lang_pred", "score"]
    assert suffix_dedup.without_copies(docs).columns == docs.columns
    assert {r["copies"] for r in suffix_dedup.without_copies(docs).collect()} == {7}
    marks = language.Labeller(field)(["\u00b2 3 .", "a \u00b2"])
    assert marks[0][0] is None and marks[1][0] == "en"


def test_one_of_each_group_keeps_texts_that_share_an_id(spark):
    rows = [(1, "alpha beta gamma delta"), (1, "one two three four five six"), (2, "Alpha beta gamma delta"), (None, "seven eight nine ten"), (1, "alpha beta gamma delta")]
    got = simhash.one_of_each_group(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r["doc_id"] or 0, r["text"]) for r in got) == [(0, rows[3][1]), (1, rows[0][1]), (1, rows[1][1])]


def test_empty_tables_of_the_other_operators(spark, docs):
    none = docs.where("false")
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    bench = spark.createDataFrame([(1, "some words of an item")], "item_id long, text string")
    assert quality.score_documents(none, labels).count() == 0
    assert decontaminate.contaminated(none, bench).count() == 0 == decontaminate.clean_documents(none, bench).count()
