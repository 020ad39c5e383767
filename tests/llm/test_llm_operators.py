"""The training-data operators against brute force, on a small table with nulls, empty and long texts,
repeated rows and extra columns whose names clash."""

import hashlib
import random
import zlib
from collections import Counter
from fractions import Fraction

import numpy as np
import pytest

pytest.importorskip("featshard.llm")

from featshard.llm import attention_lm, chat, mixing, near_dedup, order_minhash, packing, quality, token_counts, token_orc, url_graph  # noqa: E402
from featshard.llm.common import new_path  # noqa: E402
from featshard.llm.encoders import Encoder, vocabulary  # noqa: E402

BYTE, WORD = vocabulary("byte_bpe_50k.json"), vocabulary("word_bpe_49k.json")


def texts():
    rng = random.Random(3)
    vocab = ["".join(rng.choice("aeioustnrlé") for _ in range(rng.randint(1, 7))) for _ in range(400)]
    base = [" ".join(rng.choice(vocab) for _ in range(rng.randint(60, 200))) for _ in range(30)]
    out = list(base)
    for t in base[:10]:
        w = t.split()
        for _ in range(6):
            v = list(w)
            v[rng.randrange(len(v))] = rng.choice(vocab)
            out.append(" ".join(v))
        out.append(t)
        out.append(t.upper())
    out += [None, "", " \n\t ", "one", "one two", "ONE two", "x" * 5000, " ".join(rng.choice(vocab) for _ in range(20000)), "<|endoftext|> <s> \\ 日本語 café\xa0½", "it's we'll  two\n\nthree ''s 12 a1b2 _x__y"]
    return out


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en", f"s{i % 3}" if i % 7 else None, 1, "x", 2, "y", 3) for i, t in enumerate(texts())]
    rows += [(None, "null id", None, None, None, None, None, None, None), (None, None, None, None, None, None, None, None, None), (5, rows[5][1], *rows[5][2:])]
    schema = "doc_id bigint, text string, lang string, source string, n_chars bigint, label string, sig int, _bucket string, mix_slot int"
    return spark.createDataFrame(rows, schema).repartition(5)


@pytest.fixture(scope="module")
def empty(docs):
    return docs.where("false")


def pairs(df):
    return df.toPandas()


def test_encoder_equals_library():
    sample = [t for t in texts() if t is not None] + ["a  b   c", "\r\n x", "İstanbul ÀÉ", "tab\tnew", "‘quote’ – dash… €5", "<|startoftext|>hi", "ª º µ ² ³ ¹ ¼"]
    for path in (BYTE, WORD):
        e = Encoder(path)
        want = [x.ids for x in e.library.encode_batch(sample, add_special_tokens=False)]
        assert [e.ids(t) for t in sample] == want
        assert [e.count(t) for t in sample] == list(map(len, want))
        assert e.ids(None) == [] and e.count(None) == 0


def test_whole_tokens_are_proven():
    e = Encoder(BYTE)
    for s in random.Random(1).sample(sorted(e.prove_whole_tokens()), 500):
        assert len(e.library.encode(s, add_special_tokens=False).ids) == 1


def test_token_counts(docs, empty):
    e = Encoder(BYTE)
    got = pairs(token_counts.count_tokens(docs, BYTE))
    src = {r["doc_id"]: r["text"] for r in docs.where("doc_id is not null").collect()}
    assert len(got) == docs.count()
    for r in got[got["doc_id"].notna()].itertuples():
        t = src[int(r.doc_id)] or ""
        n = len(e.library.encode(t, add_special_tokens=False).ids)
        assert (r.n_bytes, r.n_tokens, r.over_limit) == (len(t.encode()), n, n > 512)
    assert token_counts.count_tokens(empty, BYTE).count() == 0


def test_token_files(spark, docs, empty):
    e = Encoder(WORD)
    out = new_path(spark, "t")
    token_orc.write_tokens(docs, out, WORD, partitions=3)
    got = pairs(token_orc.token_digest(spark, out)).sort_values("start")
    assert len(got) == docs.count() and got["doc_id"].iloc[2:].is_monotonic_increasing
    src = {r["doc_id"]: r["text"] for r in docs.where("doc_id is not null").collect()}
    at = 0
    for r in got.itertuples():
        assert r.start == at
        at += r.n_tokens
        if r.doc_id == r.doc_id:
            ids = [*e.library.encode(src[int(r.doc_id)] or "", add_special_tokens=False).ids, 1]
            assert r.n_tokens == len(ids) and r.ids_crc32 == zlib.crc32(np.array(ids, "<u4").tobytes())
    assert [r["doc_id"] for r in token_orc.lookup(spark, out, [3]).collect()] == [3]
    plan = token_orc.lookup(spark, out, [3])._jdf.queryExecution().toString()
    assert "PushedFilters" in plan and "doc_id" in plan
    none = new_path(spark, "t")
    token_orc.write_tokens(empty, none, WORD)
    assert token_orc.token_digest(spark, none).count() == 0


def brute_components(rows, percent=85, shingle=3):
    sets = {}
    for i, t in rows:
        w = (t or "").encode().lower().split()
        sets.setdefault(i, set()).add(frozenset(zip(*[w[k:] for k in range(shingle)])) if len(w) >= shingle else frozenset([tuple(w)] if w else []))
    parent = {i: i for i in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for n, i in enumerate(ids):
        for j in ids[:n]:
            for a in sets[i]:
                for b in sets[j]:
                    if a and b and 100 * len(a & b) >= percent * len(a | b):
                        x, y = sorted((root(i), root(j)))
                        parent[y] = x
    return {i: root(i) for i in ids}


def test_near_duplicates(spark, docs, empty):
    rows = [(r["doc_id"], r["text"]) for r in docs.collect() if r["doc_id"] is not None]
    want = brute_components(rows)
    got = pairs(near_dedup.near_duplicates(spark, docs))
    assert len(got) == docs.count()
    for r in got.itertuples():
        if r.doc_id == r.doc_id:
            assert want[int(r.doc_id)] == r.component_id and r.kept == (r.doc_id == r.component_id)
        else:
            assert r.kept
    assert set(got[got["n_shingles"] == 0]["doc_id"].dropna().astype(int)) == {i for i, t in rows if not (t or "").split()}
    assert near_dedup.near_duplicates(spark, empty).count() == 0


def test_near_duplicates_large_group_in_blocks(spark):
    """A group of variants whose similarities straddle the threshold, in blocks of 16."""
    rng = random.Random(5)
    base = [f"w{i}" for i in range(60)]
    rows = []
    for i in range(150):
        w = list(base)
        for _ in range(rng.randint(0, 3)):
            w[rng.randrange(60)] = f"v{rng.randrange(1000)}"
        rows.append((i, " ".join(w)))
    want = brute_components(rows)
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["doc_id"]: r["component_id"] for r in near_dedup.near_duplicates(spark, df, block=16).collect()}
    assert got == want


def test_near_duplicates_behind_unlike_heads(spark):
    """Two near copies; in every bucket that holds both, the smallest and the largest id are unlike them."""
    rng = random.Random(11)
    word = lambda: f"w{rng.randrange(10**9)}"
    a = [word() for _ in range(240)]
    b = a[:-8] + [word() for _ in range(8)]
    sig = lambda w: near_dedup.minhashes(near_dedup.shingle_set(" ".join(w)), 48)
    keys = lambda s: near_dedup.tensored_keys(s[None], 8, 3)[0]
    sig_a, sig_b = sig(a), sig(b)
    passages = [a[i : i + 3] for i in range(238)]
    least = np.stack([sig(x) for x in passages]).argmin(axis=0)  # the passage behind each minhash
    low, high = [], []
    for t in np.flatnonzero(keys(sig_a) == keys(sig_b)):
        of = dict.fromkeys(int(least[x]) for x in (*range(3 * (t // 8), 3 * (t // 8) + 3), *range(24 + 3 * (t % 8), 27 + 3 * (t % 8))))
        for heads in (low, high):
            w = []
            while not w or keys(sig(w))[t] != keys(sig_a)[t]:
                w = [x for i in rng.sample(list(of), len(of)) for x in passages[i]] + [word() for _ in range(6)]
            heads.append(" ".join(w))
            assert max((sig(w) == s).sum() for s in (sig_a, sig_b)) < 29
    assert low
    rows = [*enumerate(low), (5000, " ".join(a)), (5001, " ".join(b)), *((9000 + i, t) for i, t in enumerate(high))]
    want = brute_components(rows)
    assert want[5001] == 5000
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["doc_id"]: r["component_id"] for r in near_dedup.near_duplicates(spark, df).collect()}
    assert got == want


def test_tensored_keys_are_pairs_of_parts():
    a = np.arange(48, dtype=np.int32)[None]
    b = a.copy()
    b[0, 0:3] += 1  # first part of the first collection differs
    same = (near_dedup.tensored_keys(a, 8, 3) == near_dedup.tensored_keys(b, 8, 3)).reshape(8, 8)
    assert not same[0].any() and same[1:].all()


def test_quality_counts_and_order(docs, empty):
    texts_ = [r["text"] for r in docs.collect()] + ["a b c a b c a b c", "x\nx\n\ny\nx", "# | & a"]
    for t in texts_:
        m, w = quality.Measures(t), (t or "").split()
        c = Counter(zip(w, w[1:], w[2:]))
        hit = {i + k for i in range(len(w) - 2) if c[(w[i], w[i + 1], w[i + 2])] > 1 for k in range(3)}
        lines = [x for x in (t or "").split("\n") if x.split()]
        if t and "\xa0" not in t:
            assert (m.n_words, m.n_repeat_words, m.n_dup_lines) == (len(w), len(hit), len(lines) - len(set(lines)))
    import itertools

    sets = [{i for i, t in enumerate(texts_) if quality.first_rejection(quality.Measures(t), list(o)) is None} for o in itertools.islice(itertools.permutations(quality.RULES), 12)]
    assert all(s == sets[0] for s in sets)
    slow = {"slow": lambda m: sum(range(20000)) < 0, "quick": lambda m: True}
    assert quality.order_rules(["a"] * 20, slow) == ["quick", "slow"]
    got = pairs(quality.judge(docs, quality.learn_order(docs)))
    assert len(got) == docs.count() and not (got["base_failed"] & got["kept"]).any()
    assert quality.apply_cascade(docs, list(quality.RULES)).count() == got["kept"].sum()
    assert quality.judge(empty, quality.learn_order(empty)).count() == 0


def test_chat_round_trip(spark):
    rng = random.Random(2)
    bits = ["<s>", "</s>", "[INST]", "[/INST]", "\\", "[", "<", "hi ", "é", "\n", " [/INST]", "s>", "日"]
    rows = []
    for i in range(40):
        for t in range(rng.randint(1, 5)):
            rows.append((i, t, rng.choice(["user", "assistant", "system"]), "".join(rng.choice(bits) for _ in range(rng.randint(0, 8))), 1))
    rows += [(41, 0, None, None, 1), (41, 0, None, None, 1), (None, 1, "assistant", "x", 1), (42, 0, "assistant", "z" * 300000, 1)]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string, piece int").repartition(3)
    formatted = chat.write_formatted(spark, df, new_path(spark, "c"))
    got = {r["conv_id"]: r for r in chat.conversation_digest(formatted).collect()}
    for conv in {r[0] for r in rows}:
        mine = sorted(((t, r or "", x or "") for c, t, r, x, _ in rows if c == conv))
        assert got[conv]["n_turns"] == len(mine)
        assert got[conv]["turns_sha256"] == hashlib.sha256("".join(f"{r}\n{x}\n" for _, r, x in mine).encode()).hexdigest()
        loss = "".join(x for _, r, x in mine if r == "assistant")
        assert (got[conv]["loss_chars"], got[conv]["loss_sha256"]) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
    whole = "".join(r["piece"] for r in formatted.where("conv_id = 3").orderBy("turn").collect())
    assert len(whole) == got[3]["formatted_chars"] and chat.parse(whole) == [(r, x) for c, t, r, x, _ in rows if c == 3]
    assert chat.conversation_digest(chat.format_turns(df.where("false"))).count() == 0


def test_chat_keeps_batches_of_empty_texts(spark):
    rows = [(i, t, "assistant" if t else "user", "" if i % 2 else None) for i in range(6) for t in range(3)]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")
    for parts in (1, 4):
        formatted = chat.write_formatted(spark, df.repartition(parts), new_path(spark, "c"))
        assert formatted.count() == len(rows)
        got = {r["conv_id"]: r for r in chat.conversation_digest(formatted).collect()}
        want = hashlib.sha256(b"user\n\nassistant\n\nassistant\n\n").hexdigest()
        assert {i: (r["n_turns"], r["turns_sha256"], r["loss_chars"]) for i, r in got.items()} == {i: (3, want, 0) for i in range(6)}


def test_url_rules_have_the_words_of_the_contract(spark, tmp_path):
    """Through the query: block com/en/, allow example.com/en/7, allow net/de/, block example.net/de/8, block org/es/."""
    from featshard.llm import queries

    rows = [
        (1, "http://b.com/en/1", "com/en/", "block"), (2, "http://example.com/en/70", "example.com/en/7", "allow"), (3, "http://www.example.com/en/8", "com/en/", "block"),
        (4, "http://other.net/de/8", "net/de/", "allow"), (5, "http://example.net/de/81", "example.net/de/8", "block"), (6, "http://a.example.net/de/9", "net/de/", "allow"),
        (7, "http://x.org/es/1", "org/es/", "block"),
    ]
    spark.createDataFrame([(i, url, "") for i, url, _, _ in rows], "page_id bigint, url string, html string").write.parquet(f"{tmp_path}/pages.parquet")
    got = queries.op9_url_graph(spark, str(tmp_path)).collect()
    assert sorted((r["page_id"], r["rule"], r["verdict"]) for r in got) == [(i, rule, verdict) for i, _, rule, verdict in rows]


def test_url_rules_and_propagation(spark):
    rows = [
        (1, "http://A.Example.COM/en/7?x#y", ""), (2, "https://b.com/en/1", ""), (3, "x://example.net/de/81", ""), (4, "http://example.net/de/9", ""),
        (5, None, None), (6, "no scheme", ""), (7, "http://good.io/p", "<a href='http://a.example.com/en/7'>"), (8, "http://bad.io?q", "<a HREF=\"//b.com/en/2\">"), (9, "http://xcom/en/1", ""), (10, "http://q.org/es/x://y", ""),
    ]
    rows = [(*r, "z") for r in rows] * 2
    got = {r["page_id"]: r for r in url_graph.judge_pages(spark, spark.createDataFrame(rows, "page_id bigint, url string, html string, host string")).collect()}
    assert [(got[i]["rule"], got[i]["verdict"]) for i in (1, 2, 3, 4, 10)] == [("example.com/en/7", "allow"), ("com/en/", "block"), ("example.net/de/8", "allow"), ("net/de/", "block"), ("org/es/", "block")]
    assert (got[1]["host"], got[1]["path"]) == ("a.example.com", "/en/7") and (got[8]["host"], got[8]["path"]) == ("bad.io", "")
    assert (got[5]["host"], got[5]["path"], got[5]["verdict"]) == ("", "", "allow") and got[6]["host"] == ""
    assert got[9]["rule"] is None and got[8]["verdict"] == "block" and got[7]["verdict"] == "allow"  # links to bad hosts
    edges = spark.createDataFrame([("a", "b", 1), ("b", "c", 1), ("b", "a", 3)], "src string, dst string, n bigint")
    rank = {r["host"]: r["rank"] for r in url_graph.personalised_rank(spark, edges, spark.createDataFrame([("a", 2)], "host string, weight bigint")).collect()}
    v = np.array([1.0, 0, 0])
    for _ in range(200):
        flow = 0.85 * np.array([0.75 * v[1], v[0], 0.25 * v[1]])
        v = flow + np.array([1 - flow.sum(), 0, 0])
    assert np.allclose([rank["a"], rank["b"], rank["c"]], v, atol=1e-4)


def test_rank_settles_at_production_settings(spark):
    """A chain longer than a dozen links and a hub over the split, against power iteration to the end."""
    rng = random.Random(4)
    links = Counter((f"c{i}", f"c{i + 1}") for i in range(40))
    for _ in range(400):
        a, b = rng.randrange(60), rng.randrange(60)
        if a != b:
            links[(f"h{a}", f"h{b}")] += 1
    links.update({("hub", f"h{i}"): 1 for i in range(30)} | {("h1", "hub"): 1, ("c40", "hub"): 2})
    edges = spark.createDataFrame([(a, b, n) for (a, b), n in links.items()], "src string, dst string, n bigint")
    seeds = {"c0": 2, "h3": 1, "alone": 1}
    got = {r["host"]: r["rank"] for r in url_graph.personalised_rank(spark, edges, spark.createDataFrame(list(seeds.items()), "host string, weight bigint"), hub_links=7).collect()}
    out = Counter()
    for (a, _), n in links.items():
        out[a] += n
    start = {h: w / 4 for h, w in seeds.items()}
    v = dict(start)
    for _ in range(400):
        flow = Counter()
        for (a, b), n in links.items():
            flow[b] += 0.85 * v.get(a, 0) * n / out[a]
        rest = 1 - sum(flow.values())
        v = {h: flow[h] + rest * start.get(h, 0) for h in {*flow, *start}}
    assert max(abs(got.get(h, 0) - x) for h, x in v.items()) < 1e-5 and got["c40"] > 0 and abs(sum(got.values()) - 1) < 1e-9


def test_planted_links_change_verdicts(spark, sf_dir):
    """The given pages with links between hosts added: who links to blocked hosts is blocked."""
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html")
    bad = [(10_000 + i, f"http://farm{i}.test/p", "<a href='http://spam.org/es/x'>x</a>") for i in range(5)] + [(10_010, "http://spam.org/es/x", "")]
    good = [(10_020 + i, f"http://shop{i}.test/", "") for i in range(5)] + [(10_030, "http://www.example.com/en/7", "".join(f"<a href='//shop{i}.test/'>" for i in range(5)))]
    both = pages.unionByName(spark.createDataFrame(bad + good, pages.schema))
    got = {r["page_id"]: r for r in url_graph.judge_pages(spark, both).where("page_id >= 10000").collect()}
    assert all(got[10_000 + i]["verdict"] == "block" and got[10_000 + i]["rule"] is None for i in range(5))
    assert all(got[10_020 + i]["verdict"] == "allow" and got[10_020 + i]["trust"] > 0 for i in range(5))
    assert url_graph.judge_pages(spark, pages.where("false")).count() == 0


def test_packing(spark, docs, empty):
    assert packing.cut_pieces(5, 2) == [(0, 1), (1, 2), (3, 2)] and packing.cut_pieces(4, 2) == [(0, 2), (2, 2)] and packing.cut_pieces(1, 2) == [(0, 1)]
    rng = random.Random(4)
    for cap, top in ((30, 30), (100, 60), (64, 9), (50, 20)):
        for _ in range(30):
            counts = Counter(rng.randint(1, top) for _ in range(rng.randint(1, 200)))
            plan, n = packing.plan_packing(dict(counts), cap)
            fill, used = {}, Counter()
            for length, a, b, seq, off in plan:
                used[length] += b - a
                for k in range(b - a):
                    fill.setdefault(seq + k, []).append((off, length))
            assert used == counts and sorted(fill) == list(range(n))
            for items in fill.values():
                at = 0
                for off, length in sorted(items):
                    assert off == at
                    at += length
                assert at <= cap
            total = sum(k * v for k, v in counts.items())
            assert n <= max(-(-total // cap), sum(v for k, v in counts.items() if 2 * k > cap)) * 11 / 9 + 2
    got = pairs(packing.pack(spark, packing.token_pieces(docs, BYTE)))
    e = Encoder(BYTE)
    per = got.dropna(subset=["doc_id"]).groupby("doc_id")["length"].sum()
    for r in docs.where("doc_id is not null and doc_id <> 5").collect():
        assert per[r["doc_id"]] == len(e.ids(r["text"])) + 1
    for _, x in got.sort_values("offset").groupby("sequence_id"):
        assert (x["offset"].to_numpy() == (x["length"].cumsum() - x["length"]).to_numpy()).all() and x["length"].sum() <= 2048
    assert packing.pack(spark, packing.token_pieces(empty, BYTE)).count() == 0


def test_mixing(spark, docs, empty):
    weights = {"a": Fraction(1, 2), "b": Fraction(3, 10), "c": Fraction(1, 5)}
    slots = mixing.pfair_slots({"a": 500, "b": 300, "c": 200}, weights)
    seen = Counter()
    for t, s in enumerate(slots, 1):
        seen[s] += 1
        assert all(abs(seen[k] - t * w) < 1 for k, w in weights.items())
    assert mixing.pfair_slots({"a": 2, "b": 0, "c": 9}, weights).count("c") == 9
    got = pairs(mixing.mix_sources(spark, docs, most_blocks=40))
    assert sorted(got["mix_position"]) == list(range(docs.count())) and list(got.columns[:2]) == ["doc_id", "text"]
    assert mixing.mix_sources(spark, empty).count() == 0


def test_fingerprints(spark, docs, empty):
    got = pairs(order_minhash.edit_likeness(spark, docs))
    src = [(r["doc_id"], r["text"] or "") for r in docs.collect()]
    order = sorted(src, key=lambda r: (r[0] is None, -(r[0] or 0), r[1].encode()))
    by = {}
    for (i, t), (_, nxt) in zip(order, order[1:] + order[:1]):
        h = len(t) // 2
        by.setdefault(i, []).append(hashlib.sha256((t[: len(t) - h] + nxt[:h]).encode()).hexdigest())
    mine = {}
    for r in got.itertuples():
        mine.setdefault(None if r.doc_id != r.doc_id else int(r.doc_id), []).append(r.edited_sha256)
    assert {k: sorted(v) for k, v in mine.items()} == {k: sorted(v) for k, v in by.items()}
    long = got[(got["n_chars"] > 300) & (got["near_next"] < 0.3)]  # neighbours that are not copies
    assert len(long) > 40
    assert (long["near_edited"] > long["near_next"]).mean() > 0.85 and got["near_edited"].between(0, 1).all()
    prints = {}
    for r in order_minhash.fingerprints(docs).collect():
        assert prints.setdefault(r["text"] or "", r["fingerprint"]) == r["fingerprint"]
    words = [f"w{i}" for i in range(200)]
    swapped = words[100:] + words[:100]
    one = words[:100] + ["new"] + words[101:]
    rows = spark.createDataFrame([(1, " ".join(words)), (2, " ".join(one)), (3, " ".join(swapped)), (4, " ".join(reversed(words)))], "doc_id bigint, text string")
    sig = {r["doc_id"]: np.array(r["sig"]) for r in order_minhash.fingerprints(rows).collect()}
    like = lambda a, b: float((sig[a] == sig[b]).mean())
    assert like(1, 2) > 0.8 and like(1, 2) > like(1, 3) > like(1, 4)
    assert order_minhash.edit_likeness(spark, empty).count() == 0


def brute_order_minhash(words, hashes, sketches=64):
    """By definition: for each sketch, the two elements with the smallest hash, counted from the sketch's
    point of the ring on, in text order. ``hashes``: position -> 38-bit hash of its numbered pair."""
    out = []
    for i in range(sketches):
        turned = sorted(hashes.items(), key=lambda x: ((x[1] - (i << 32) + (1 << 37)) % (1 << 38), x[0]))[:2]
        out.append(tuple(p for p, _ in sorted(turned)))
    return out


def test_order_minhash_by_definition(spark):
    rng = random.Random(8)
    rows = [(i, " ".join(rng.choice("abcdefghijklmnop") for _ in range(n))) for i, n in enumerate((0, 1, 2, 3, 5, 20, 70, 300, 2000))]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    f = order_minhash
    got = df.select("doc_id", "text", f.numbered_kmers(f.F.col("text")).alias("e"), f.signature(f.F.col("text")).alias("sig")).collect()
    for r in got:
        words = r["text"].split()
        seen, number = Counter(), {}
        for p, pair in enumerate(zip(words, words[1:] or [None])):
            number[p] = (pair, seen[pair])
            seen[pair] += 1
        hashes = {x & ((1 << 26) - 1): x >> 26 for x in r["e"]}
        assert set(hashes) == set(number) and len(set(hashes.values())) == len(set(number.values())) == len(number)
        picked = brute_order_minhash(words, hashes) if hashes else [()] * 64
        assert len(r["sig"]) == 64
        names: dict = {}
        for pair, value in zip(picked, r["sig"]):  # equal picks have equal numbers, others other ones
            key = tuple(number[p] for p in pair)
            assert names.setdefault(key, value) == value
        assert len(set(names.values())) == len(names)


def test_order_minhash_error_is_that_of_64_draws(spark):
    """Likeness of texts with 5 % of their words changed: no wider than 64 independent draws."""
    rng = random.Random(12)
    rows = []
    for i in range(40):
        w = [f"w{rng.randrange(10**6)}" for _ in range(1000)]
        v = list(w)
        for k in rng.sample(range(1000), 50):
            v[k] = f"v{rng.randrange(10**6)}"
        rows += [(2 * i, " ".join(w)), (2 * i + 1, " ".join(v))]
    sig = {r["doc_id"]: np.array(r["sig"]) for r in order_minhash.fingerprints(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    like = np.array([(sig[2 * i] == sig[2 * i + 1]).mean() for i in range(40)])
    p = like.mean()
    assert 0.6 < p < 0.76 and like.std() < 1.35 * (p * (1 - p) / 64) ** 0.5


def test_next_rows_with_outlying_ids(spark):
    """One id far off the others does not put all rows into one bucket."""
    ids = [*range(0, 3000, 3), 1 << 60, -(1 << 62)]
    df = spark.createDataFrame([(i, f"t{i}") for i in ids], "doc_id bigint, text string")
    bounds = order_minhash._ranges(df, 100)
    sizes = [r["count"] for r in df.groupBy(order_minhash._range_of(order_minhash.F.col("doc_id"), bounds)).count().collect()]
    assert max(sizes) < 300 and sum(sizes) == len(ids)
    made = order_minhash.with_next(df.withColumn("sig", order_minhash.signature(order_minhash.F.col("text"))), 100)
    order = sorted(ids, reverse=True)
    assert {r["doc_id"]: r["next_text"] for r in made.collect()} == {a: f"t{b}" for a, b in zip(order, order[1:] + order[:1])}


def small_model(rows=50, seed=0):
    rng = np.random.default_rng(seed)
    states = attention_lm.States.from_counts(np.arange(rows), rng.random((rows, attention_lm.STATES)), rng.random((rows, attention_lm.STATES)))
    w = attention_lm.initial_weights()
    return attention_lm.Model(states, w | {"o": rng.normal(0, 0.5, w["o"].shape).astype(np.float32)}).prepare()


def test_attention_model():
    m, rng = small_model(), np.random.default_rng(1)
    x = rng.integers(0, 50, (2, attention_lm.WINDOW))
    total = sum(10.0 ** m.log10(x, np.full_like(x, k)) for k in range(1, 50))
    assert np.allclose(total, 1 - 0.001 / 50, atol=1e-4)
    y = rng.integers(1, 50, x.shape)
    later = x.copy()
    later[:, 10:] = 7
    assert np.allclose(m.log10(x, y)[:, :10], m.log10(later, y)[:, :10], atol=1e-5)  # causal
    assert not np.allclose(m.log10(x, y)[:, 10:], m.log10(later, y)[:, 10:], atol=1e-3)
    live = np.ones(x.shape, bool)
    grad, loss = m.gradient(x, y, live)
    assert np.isclose(loss, -(m.log10(x, y) * np.log(10)).mean(), atol=1e-4)
    for name, at in (("qkv", (3, 4)), ("qkv", (2, 11)), ("qkv", (1, 20)), ("o", (0, 3)), ("b", (2,)), ("s", (0,)), ("pq", (4, 2)), ("pk", (1, 5))):
        both = []
        for eps in (1e-2, -1e-2):
            w = {n: v.copy() for n, v in m.w.items()}
            w[name][at] += eps
            both.append(attention_lm.Model(m.states, w).gradient(x, y, live)[1])
        assert abs((both[0] - both[1]) / 2e-2 - grad[name][at]) < 2e-3
    for n in (1, 5, 15, 16, 17, 30, 31, 100):
        for stride in (attention_lm.STRIDE, attention_lm.WINDOW):
            at, scored = attention_lm.windows(np.array([n, 3]), stride)
            assert sorted(at[scored]) == list(range(n + 3))
    sizes = [np.array(x, dtype=np.int64) for x in ([1, 3], [254, 255, 256], [1], [2000, 510, 1])]
    import pyarrow as pa

    back, n = attention_lm.from_bytes(pa.array([attention_lm.long_bytes(x) for x in sizes], pa.binary()))
    assert back.tolist() == np.concatenate(sizes).tolist() and n.tolist() == [2, 3, 1, 3]


def test_scores_by_definition():
    """Every subword scored once, in its window, place by place with plain loops."""
    m, rng = small_model(), np.random.default_rng(2)
    lengths = np.array([40, 1, 16, 17])
    ids = rng.integers(1, 49, lengths.sum())
    got = attention_lm.log_probabilities(m, ids, lengths, 49)
    w, s, width = m.w, m.states, attention_lm.WIDTH
    want, first = [], 0
    for n in lengths:
        seq = ids[first : first + n]
        x = [49, *seq[:-1]]
        for t in range(n):
            k = 0 if t < attention_lm.WINDOW else -(-(t + 1 - attention_lm.WINDOW) // attention_lm.STRIDE)
            start = k * attention_lm.STRIDE
            e = [s.of_id[i].astype(float) @ w["qkv"] for i in x[start : t + 1]]
            q = e[-1][:width] + w["pq"][t - start]
            a = np.exp([q @ (v[width : 2 * width] + w["pk"][j]) / width**0.5 for j, v in enumerate(e)])
            out = sum(p * v[2 * width :] for p, v in zip(a / a.sum(), e))
            z = np.exp(out @ w["o"] + w["s"] * np.log(s.of_id[x[t]] + 1e-4) + w["b"])
            want.append(np.log10((z / z.sum()) @ s.emits[seq[t]]))
        first += n
    assert np.allclose(got, want, atol=1e-4)


def test_attention_model_reuses_its_arrays():
    """A batch after the first takes no new array as large as its places times the states, and leaves nothing behind
    that a smaller batch would see."""
    import tracemalloc

    m, rng = small_model(), np.random.default_rng(3)
    x, y = rng.integers(0, 50, (2, 128, attention_lm.WINDOW))
    live = np.ones(x.shape, bool)
    for step in (lambda: m.log10(x, y), lambda: m.gradient(x, y, live)):
        step()
        tracemalloc.start()
        step()
        peak = tracemalloc.get_traced_memory()[1]
        tracemalloc.stop()
        assert peak < x.size * attention_lm.STATES * 4
    fresh = small_model()
    assert np.allclose(m.log10(x[:3], y[:3]), fresh.log10(x[:3], y[:3]), atol=1e-6)
    (again, loss), (grad, first) = m.gradient(x[:3], y[:3], live[:3]), fresh.gradient(x[:3], y[:3], live[:3])
    assert np.isclose(loss, first, atol=1e-6) and all(np.allclose(again[n], grad[n], atol=1e-6) for n in grad)


def test_new_words_take_the_short_way(monkeypatch):
    """Letters, with a mark behind or not, are merged without the split of whole texts; all ids are the library's."""
    tool = attention_lm.Subwords(BYTE)
    packed, whole = tool.encoder.packed, []
    monkeypatch.setattr(tool.encoder, "packed", lambda text: whole.append(text) or packed(text))
    letters = ["and", "wherer,", "Èonai", "éèle,", "çédille!", "straße.", "ñosíga?", "łódź;", "ª:"]
    others = [",", "a,b", "é²", "é²,", "x..", "日本,", "e\u0301t,", "don't", "'s", "é's.", "7.", "é7,", "_,", "<|endoftext|>", "￿.", "mail4.example.com"]
    for word in letters + others:
        got = np.frombuffer(tool.ids_of[word], dtype="<i4").tolist()
        assert got == tool.encoder.library.encode(" " + word, add_special_tokens=False).ids, word
        assert word not in letters or not whole, word


def test_marks_behind_words_are_looked_up_apart():
    """A word is merged and kept once, whatever marks end it; all ids are the library's."""
    import pyarrow as pa

    tool = attention_lm.Subwords(BYTE)
    words = ["wherer", "wherer,", "wherer!!", 'wherer?"', "çédé", "çédé...", "7.", "don't!", "é×!", "²:", "!!", "-", "日本,", "a|.", "<|endoftext|>", "<|endoftext|>.", "x<|endoftext|>y!"]
    for at in (0, 1, 5):  # also of a slice
        got = tool.codes(pa.array(words).slice(at))
        assert [np.frombuffer(x, dtype="<i4").tolist() for x in got] == [tool.encoder.library.encode(" " + w, add_special_tokens=False).ids for w in words[at:]]
    assert {w for w in tool.ids_of if w.startswith(("wherer", "çédé"))} == {"wherer", "çédé"}


def test_batches_follow_the_windows():
    rng = np.random.default_rng(4)
    row_of, lengths, end = rng.permutation(60), np.array([40, 1, 0, 16, 17, 3, 0]), 59
    ids = rng.integers(0, 59, lengths.sum())
    for stride in (attention_lm.STRIDE, attention_lm.WINDOW):
        at, live = attention_lm.windows(lengths, stride)
        made = list(attention_lm._batches(row_of, ids, lengths, end, 3, stride))
        x, y, scored = (np.concatenate(part) for part in zip(*made))
        before = attention_lm.before(ids, lengths, end)
        assert (scored == live).all() and max(map(len, made[0])) == 3
        assert (at[live] == np.arange(len(ids))).all()  # the scored places are all positions in order
        assert (y[at >= 0] == row_of[ids[at[at >= 0]]]).all() and (x[at >= 0] == row_of[before[at[at >= 0]]]).all()


def test_scoring_holds_few_copies_of_its_ids():
    """Beside the packed ids, rows before and after in 32 bits and the results in 32 bits; no 64-bit copy of all."""
    import tracemalloc

    m, rng = small_model(), np.random.default_rng(6)
    lengths = np.full(1000, 1000)
    ids = rng.integers(1, 49, lengths.sum()).astype("<u2")
    wide = attention_lm.log_probabilities(m, ids[:50_000].astype(np.int64), lengths[:50], 49)
    tracemalloc.start()
    got = attention_lm.log_probabilities(m, ids, lengths, 49)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert np.allclose(got[:50_000], wide, atol=1e-6)
    assert peak < 18 * len(ids)


def test_gradient_of_a_batch_is_the_mean_of_its_windows():
    """Also with weights that reach the bounds of the exponents."""
    rng = np.random.default_rng(5)
    x, y = rng.integers(0, 50, (2, 5, attention_lm.WINDOW))
    live = np.ones(x.shape, bool)
    m = small_model()
    for grown in (1, 12):
        one = attention_lm.Model(m.states, {n: v * np.float32(grown) for n, v in m.w.items()})
        grad, loss = one.gradient(x, y, live)
        each = [one.gradient(x[i : i + 1], y[i : i + 1], live[i : i + 1]) for i in range(5)]
        assert np.isclose(loss, np.mean([e[1] for e in each]), rtol=1e-5)
        for n in grad:
            assert np.allclose(grad[n], np.mean([e[0][n] for e in each], axis=0), rtol=1e-3, atol=1e-5), n
        scored = -(one.prepare().log10(x, y) * np.log(10)).mean()
        assert np.isfinite(scored) and np.isclose(loss, scored, rtol=1e-4)


def test_places_of_words_either_way():
    import pyarrow as pa

    head = pa.array(["the", "of", "é", "x"])
    for words in ([], ["of"], ["a", "é", "of", "a"], ["the", "no", "x", "x", "of", "é", "no", "the", ""]):
        want = [head.to_pylist().index(w) if w in head.to_pylist() else -1 for w in words]
        assert attention_lm.places_in(head, pa.array(words, pa.string())).tolist() == want
        assert attention_lm.places_in(head.slice(4), pa.array(words, pa.string())).tolist() == [-1] * len(words)


def test_word_counts_stay_where_they_lie(spark, docs):
    plan = attention_lm.score_texts(spark, docs, BYTE)._jdf.queryExecution().executedPlan().toString()
    at = plan.index("ShuffledHashJoin")
    counts = plan.index("Bucketed: true", at)
    assert plan[at:counts].count("Exchange hashpartitioning(word") == 1 and "SortMergeJoin" not in plan  # the texts' words alone move


def test_rows_in_order_add_up_like_others():
    rng = np.random.default_rng(2)
    at, rows = np.sort(rng.integers(0, 9, 200)), rng.random((200, 3))
    want = np.zeros((10, 3))
    np.add.at(want, at, rows)
    for order in (np.arange(200), rng.permutation(200)):
        got = np.zeros((10, 3))
        attention_lm.add_rows(got, at[order], rows[order])
        assert np.allclose(got, want)


def test_language_model_scores(spark, docs, empty):
    got = pairs(attention_lm.score_texts(spark, docs, BYTE))
    assert len(got) == docs.count()
    src = [(r["doc_id"], r["text"]) for r in docs.collect()]
    held = lambda i: i is not None and zlib.crc32(str(i).encode()) % 7 == 2
    c = Counter(w for i, t in src if not held(i) for w in [*(t or "").encode().lower().split(), None])
    n, v = sum(c.values()), len(c)
    tokens = lambda t: [*(t or "").encode().lower().split(), None]
    assert sorted(got["n_tokens"]) == sorted(len(tokens(t)) for _, t in src) and set(got["train_tokens"]) == {n}
    assert sorted(got["n_known"]) == sorted(sum(c[w] > 0 for w in tokens(t)) for _, t in src)
    base = sorted(sum(np.log10((c[w] + 1) / (n + v + 1)) for w in tokens(t)) for _, t in src)
    assert np.allclose(sorted(got["base_score"]), base, rtol=1e-9) and np.isfinite(got["score"]).all() and (got["score"] < 0).all()
    assert attention_lm.score_texts(spark, empty, BYTE).count() == 0


@pytest.mark.parametrize("folder,margin", [("sf0.001", 0.03), ("sf0.01", 0.06)])
def test_model_beats_its_base_on_held_out_texts(spark, folder, margin):
    """By at least ``margin`` in log10 per token (0.049 and 0.100 when written; 0.052 at sf0.1)."""
    docs = spark.read.parquet(f"/root/testdata/{folder}/documents.parquet")
    got = pairs(attention_lm.score_texts(spark, docs, BYTE))
    held = got[got["held_out"]]
    assert (held["score"].sum() - held["base_score"].sum()) / held["n_tokens"].sum() > margin


def test_pipeline(spark, sf_dir):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    first = p.quality_stage(spark, docs, sf_dir)
    kept = {r[0] for r in first.select("doc_id").collect()}
    order = list(quality.RULES)
    assert kept == {r["doc_id"] for r in docs.collect() if quality.first_rejection(quality.Measures(r["text"]), order) is None}
    second = p.dedup_stage(spark, first, sf_dir)
    rows = [(r["doc_id"], r["text"]) for r in first.collect()]
    want = brute_components(rows, 80, 5)
    assert {r[0] for r in second.select("doc_id").collect()} == {i for i, c in want.items() if i == c}
    third = p.mixing_stage(spark, second, sf_dir)
    assert third.columns == docs.columns and third.count() == second.count()
    last = p.run(spark, sf_dir)
    assert {r[0] for r in last.select("doc_id").collect()} == {i for i, c in want.items() if i == c}


def test_weights_reach_the_packed_sequences(spark, sf_dir, tmp_path):
    """Other weights change the sequences' numbers, and first pieces come in the order of the mix."""
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    numbers = []
    for i, weights in enumerate((None, {"src0": 50, "src1": 1})):
        p.mixing_stage(spark, docs, sf_dir, weights).write.parquet(str(tmp_path / str(i)))
        mixed = spark.read.parquet(str(tmp_path / str(i)))
        places = {r["doc_id"]: k for k, r in enumerate(pairs(p.in_file_order(mixed, "k").orderBy("k")).to_dict("records"))}
        assert sorted(places.values()) == list(range(docs.count()))
        got = pairs(p.packing_stage(spark, mixed, sf_dir))
        heads = got[got["offset"] == 0].sort_values("sequence_id")
        assert heads["doc_id"].map(places).is_monotonic_increasing and heads["sequence_id"].is_unique
        assert set(got["sequence_id"]) == set(heads["sequence_id"])
        numbers.append(dict(zip(zip(got["doc_id"], got["piece"]), got["sequence_id"])))
    assert numbers[0].keys() == numbers[1].keys() and numbers[0] != numbers[1]


def test_dedup_stage_tells_repeated_and_null_ids_apart(spark):
    import corpus_pipeline as p

    a, b, c = (" ".join(f"{x}{i}" for i in range(80)) for x in "abc")
    rows = [(1, a), (1, a), (2, b), (2, c), (3, b), (None, a), (None, "x y"), (4, None), (5, "")]
    docs = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in rows], "doc_id bigint, text string, lang string, source string, n_chars bigint").coalesce(1)
    got = [(r["doc_id"], r["text"]) for r in p.dedup_stage(spark, docs, "").collect()]
    assert sorted(got, key=str) == sorted([(1, a), (2, b), (2, c), (None, "x y"), (4, None), (5, "")], key=str)


def test_packing_digests(spark, docs):
    """piece, start and ids_crc32 of every piece from the library's own ids."""
    e = Encoder(BYTE)
    got = pairs(packing.token_pieces(docs.where("doc_id is not null").dropDuplicates(["doc_id"]), BYTE, 128))
    by = {(r.doc_id, r.piece): (r.start, r.length, r.ids_crc32) for r in got.itertuples()}
    want = {}
    for r in docs.where("doc_id is not null").dropDuplicates(["doc_id"]).collect():
        ids = [*e.library.encode(r["text"] or "", add_special_tokens=False).ids, 0]
        for k, (s, n) in enumerate(packing.cut_pieces(len(ids), 128)):
            want[(r["doc_id"], k)] = (s, n, zlib.crc32(np.array(ids[s : s + n], "<u4").tobytes()))
    assert by == want


def test_placed_rows_stay_within_a_block_of_their_shares(spark):
    rows = [(i, "abc"[0 if i % 10 < 5 else 1 if i % 10 < 8 else 2]) for i in range(1000)]
    weights = {"a": Fraction(1, 2), "b": Fraction(3, 10), "c": Fraction(1, 5)}
    got = pairs(mixing.mix_sources(spark, spark.createDataFrame(rows, "doc_id bigint, source string"), weights, most_blocks=200)).sort_values("mix_position")
    block = 5
    for s, w in weights.items():
        placed = (got["source"] == s).cumsum().to_numpy()
        assert np.abs(placed - np.arange(1, 1001) * float(w)).max() < 2 * block
        at_ends = placed[block - 1 :: block] / block
        assert np.abs(at_ends - np.arange(1, 201) * float(w)).max() < 1


def test_cascade_measures_no_more_than_it_needs():
    class Seen(quality.Measures):
        pass

    m = Seen("too few words # # #")
    assert quality.first_rejection(m, ["too_short", "repeated_windows", "symbols", "repeated_lines", "word_length"]) == "too_short"
    assert set(vars(m)) <= {"text", "words", "n_words"}
    m = Seen("# " * 60)
    assert quality.first_rejection(m, ["symbols", "repeated_windows", "too_short"]) == "symbols" and "n_repeat_words" not in vars(m)


def test_token_files_hold_stripes_and_a_row_index(spark, docs):
    import glob as g

    from pyarrow import orc

    out = new_path(spark, "t")
    token_orc.write_tokens(docs, out, WORD, partitions=2)
    files = [f for f in g.glob(out.removeprefix("file://") + "/**/*.orc", recursive=True)]
    assert files
    for f in files:
        o = orc.ORCFile(f)
        assert o.nstripes >= 1 and "doc_id" in o.schema.names and o.row_index_stride > 0
        assert sum(o.read_stripe(i).num_rows for i in range(o.nstripes)) == o.nrows


def test_components_of_chains_and_stars(spark):
    rng = random.Random(9)
    edges = [(i, i + 1) for i in range(100, 160)] + [(7, i) for i in range(200, 240)] + [(rng.randrange(300, 340), rng.randrange(300, 340)) for _ in range(25)] + [(240, 300), (5, 5)]
    got = {r["node"]: r["label"] for r in near_dedup.components(spark, spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    parent = {x: x for e in edges for x in e if e[0] != e[1]}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        if a != b:
            x, y = sorted((root(a), root(b)))
            parent[y] = x
    assert got == {x: root(x) for x in parent}
