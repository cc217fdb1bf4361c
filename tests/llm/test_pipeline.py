"""Stages of the corpus pipeline against brute force."""

import hashlib
import random

import pytest

import corpus_pipeline
from ballgraph.llm import near_copies


def shingles(text):
    words = [w.decode() for w in (text or "").encode().lower().split()]
    return {tuple(words[k : k + 5]) for k in range(max(1, len(words) - 4))} if words else set()


def groups_of(rows):
    """Ids kept under exact five-word Jaccard of 0.8 or more, joined over links."""
    sets = [shingles(t) for _, t in rows]
    up = list(range(len(rows)))

    def root(v):
        while up[v] != v:
            v = up[v]
        return v

    for a in range(len(rows)):
        for b in range(a):
            both = len(sets[a] & sets[b])
            if 5 * both >= 4 * (len(sets[a]) + len(sets[b]) - both):
                up[root(a)] = root(b)
    least = {}
    for k, (i, _) in enumerate(rows):
        least[root(k)] = min(least.get(root(k), i), i)
    return sorted(least.values())


def edited(rng, words, n, new):
    words = list(words)
    for at in rng.sample(range(len(words)), n):
        words[at] = new()
    return words


def near_copy_rows(say):
    """Copies of ten texts with 0 to 12 of 150 words edited, some texts with much in common, and odd ones."""
    rng, wide = random.Random(11), say
    rows, footer = [], [wide() for _ in range(40)]
    for k in range(10):
        base = [wide() for _ in range(150)]
        rows += [(100 * k + c, " ".join(edited(rng, base, rng.randint(0, 12), wide))) for c in range(12)]
    rows += [(2000 + k, " ".join([wide() for _ in range(rng.randint(1, 12))] + footer)) for k in range(40)]
    return rows + [(3000, ""), (3001, " \n"), (3002, "one two"), (3003, "One  two"), (3004, "one two three")]


@pytest.mark.parametrize("list_limit", [64, 3])
def test_near_copies_match_all_pairs(spark, list_limit):
    rng = random.Random(10)
    rows = near_copy_rows(lambda: f"w{rng.randrange(4000)}")
    df = spark.createDataFrame([*rows, (3005, "one two three"), (None, "no id here"), (None, rows[0][1])], "doc_id long, text string")
    got = [r["doc_id"] for r in near_copies.one_of_each_group(df, list_limit=list_limit).collect()]
    want = groups_of(rows)
    assert sorted(i for i in got if i is not None) == want and got.count(None) == 1
    assert 50 < len(want) < len(rows) - 40


def test_run_keeps_one_of_each_group_of_near_copies(spark, tmp_path):
    rng = random.Random(12)
    stems = ["haus", "baum", "licht", "wasser", "stein", "garten", "feld", "wolke", "tisch", "fenster"]
    rows = [(i, t) for i, t in near_copy_rows(lambda: rng.choice(stems) + rng.choice(stems) + rng.choice(["en", "er", "ung", "keit"])) if i < 3000]
    docs = spark.createDataFrame([(i, t, "de", "s", len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, "an item that no document has in any place at all, as it is in other words")], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    got = {r["doc_id"] for r in corpus_pipeline.run(spark, str(tmp_path)).select("doc_id").collect()}
    assert sorted(got) == groups_of(rows)


def chunks_of(lines):
    """Cut as stated: an end goes after a possible end, and where one line would be cut off at a side."""
    h, n = [int(hashlib.md5(x.encode()).hexdigest()[:8], 16) for x in lines], len(lines)
    could = [k > 0 and (h[k] + 31 * h[k - 1]) % 3 == 0 for k in range(n)]
    out, at = [], 0
    for k in range(n):
        if k == n - 1 or (could[k] and not could[k - 1] and k < n - 2):
            out.append(tuple(lines[at : k + 1]))
            at = k + 1
    return out


def test_line_stage_leaves_nothing_of_exact_copies(spark):
    rng = random.Random(13)
    say = lambda: " ".join(f"w{rng.randrange(500)}" for _ in range(4))
    bases = [[say() for _ in range(rng.randint(2, 14))] for _ in range(30)]
    rows = [(k, b) for k, b in enumerate(bases)] + [(100 + k, b) for k, b in enumerate(bases)]
    rows += [(200 + k, [say() for _ in range(rng.randint(0, 3))] + b + [say()]) for k, b in enumerate(bases)] + [(300, ["alone"]), (301, ["alone"])]
    docs = spark.createDataFrame([(i, "\n".join(b), 0) for i, b in rows], "doc_id long, text string, n_chars long")
    got = {r["doc_id"]: r["text"] for r in corpus_pipeline.line_stage(spark, docs, "").collect()}
    assert all(got[100 + k] == "" for k in range(30)) and got[301] == "alone"
    seen, want = set(), {}
    for i, lines in rows:
        keep = [c for c in chunks_of(lines) if len(c) < 2 or c not in seen]
        seen |= set(chunks_of(lines))
        want[i] = "\n".join("\n".join(c) for c in keep)
    assert got == want


def test_candidates_come_by_fingerprint(spark):
    rng = random.Random(14)
    fps = [rng.getrandbits(64) for _ in range(20)]
    fps += [fps[0], *(f ^ sum(1 << b for b in rng.sample(range(64), n)) for f in fps[:8] for n in (1, 3, 4))]
    rows = [(k, f - (1 << 64) if f >> 63 else f) for k, f in enumerate(fps)]
    got = {tuple(sorted(r)) for r in near_copies._by_fingerprint(spark.createDataFrame(rows, "cls long, fp long")).collect()}
    least = {f: k for k, f in reversed(list(enumerate(fps)))}
    want = {tuple(sorted((least[f], k))) for k, f in enumerate(fps) if least[f] != k}
    want |= {tuple(sorted((least[a], least[b]))) for a in least for b in least if 0 < (a ^ b).bit_count() <= 3}
    assert got == want and len(want) > 16


def test_list_pairs_do_not_grow_with_the_square_of_a_group(spark, monkeypatch):
    """Near copies, some of them not linked, and texts that share a long passage: few pairs are made, and the groups stay right."""
    made = []

    def group(size):
        rng, rows = random.Random(15), []
        say = lambda: f"w{rng.randrange(1 << 40)}"
        base, passage = [say() for _ in range(150)], [say() for _ in range(60)]
        rows += [(k, " ".join(edited(rng, base, rng.randint(2, 4) if k % 9 else 12, say))) for k in range(size)]
        return rows + [(1000 + k, " ".join([say() for _ in range(30)] + passage)) for k in range(size // 2)]

    def counted(*names):
        for name in names:
            real = getattr(near_copies, name)

            def run(*a, real=real):
                out = real(*a)
                made[-1] += out.count()
                return out

            monkeypatch.setattr(near_copies, name, run)

    counted("_met", "_starred")
    for size in (60, 240):
        made.append(0)
        rows = group(size)
        df = spark.createDataFrame(rows, "doc_id long, text string")
        got = [r["doc_id"] for r in near_copies.one_of_each_group(df, list_limit=16).collect()]
        assert sorted(got) == groups_of(rows)
    assert made[1] <= 8 * made[0] and made[1] <= 40 * 360


@pytest.mark.parametrize("seed", range(1))
def test_order_and_lists_before_lose_no_pair(spark, seed):
    """Texts made of few passages share many lists in a row; every group is as by all pairs."""
    rng = random.Random(seed)
    say = lambda: f"w{rng.randrange(900)}"
    passages = [[say() for _ in range(rng.randint(6, 30))] for _ in range(9)]
    rows = [(k, " ".join(sum(rng.sample(passages, rng.randint(2, 5)), []) + [say() for _ in range(rng.randint(0, 4))])) for k in range(150)]
    got = [r["doc_id"] for r in near_copies.one_of_each_group(spark.createDataFrame(rows, "doc_id long, text string"), list_limit=8).collect()]
    assert sorted(got) == groups_of(rows) and len(got) < 150
