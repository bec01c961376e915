"""Dealt operators on texts against brute force."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from pairweave.llm import chat, components, mixing, packing, personal, quality, simhash, tokens, urls, words
from pairweave.llm.common import forest, stored, word_count
from pairweave.llm.queries import vocabulary

ODD = [None, "", " ", "word", "a b", "The the THE the", "é ́x ŉ", "tab\tand\nline\r\n", "x" * 5000, "<|endoftext|> in <|endoftext|>text", "日本語 テキスト 🙂", "  two  spaces \n\n x", "don't I'll we've", "a\x1cb\x85c\xa0d"]
DOCS = "doc_id long, text string, lang string, source string, n_chars long, id string, size string, u int"


def docs(spark, texts):
    """Documents with columns whose names clash with those the operators use, one repeated row and a null id."""
    rows = [(k, t, "en", f"s{k % 3}" if k % 5 else None, len(t or ""), "x", "y", 1) for k, t in enumerate(texts)]
    rows += [rows[-1]] if rows else []
    return spark.createDataFrame(rows + ([(None, "null id", None, None, None, None, None, None)] if rows else []), DOCS)


def test_forest_and_components(spark):
    r = random.Random(1)
    edges = [(r.randrange(60), r.randrange(60)) for _ in range(45)] + [(100 + k, 101 + k) for k in range(40)] + [(7, 7), (None, 3)]
    best = {}

    def find(x):
        while best.get(x, x) != x:
            x = best[x]
        return x

    for a, b in edges:
        if a is not None and a != b:
            x, y = find(a), find(b)
            best[max(x, y)] = min(x, y)
    nodes = {x for a, b in edges if a is not None and a != b for x in (a, b)}
    got = {x["node"]: x["root"] for x in components.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {x: find(x) for x in nodes}
    flat = [(a, b) for a, b in edges if a is not None]
    u, v = forest(np.array([a for a, _ in flat]), np.array([b for _, b in flat]))
    assert {int(b): int(a) for a, b in zip(u, v, strict=True)} == {x: find(x) for x in nodes if find(x) != x}
    assert components.components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_simhash_by_brute_force(spark):
    r = random.Random(2)
    base = [" ".join(f"w{r.randrange(400)}" for _ in range(120)) for _ in range(6)]
    texts = ODD + base + [b.upper() for b in base] + [b + " tail" for b in base] + [b.replace(" ", "  ", 3) for b in base]
    table = docs(spark, texts)
    got = simhash.simhash_groups(table).collect()
    assert len(got) == table.count()

    def mark(t):
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        s = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] if len(w) >= 3 else [" ".join(w)] if w else []
        h = [xxhash.xxh64_intdigest(x.encode(), 42) for x in s]
        return sum(1 << k for k in range(64) if 2 * sum(x >> k & 1 for x in h) > len(h))

    rows = [(x["doc_id"], mark(x["text"])) for x in table.collect()]
    prints = {}
    for key, f in rows:
        prints.setdefault(f, []).append(key)
    group = {f: f for f in prints}
    for _ in range(5):
        for a in prints:
            for b in prints:
                if (a ^ b).bit_count() <= 3:
                    group[a] = group[b] = min(group[a], group[b])
    least = {}
    for f, keys in prints.items():
        least[group[f]] = min((k for k in [*keys, least.get(group[f])] if k is not None), default=None)
    want = sorted(((k, f"{f:016x}", least[group[f]]) for k, f in rows), key=str)
    assert sorted(((x["id"], x["fingerprint"], x["component_id"]) for x in got), key=str) == want
    assert simhash.simhash_groups(table.limit(0)).count() == 0


def test_tiles_of_any_size_find_all_links(spark):
    from pairweave.llm.tiles import ball, tile_links

    r = np.random.default_rng(3)
    w = r.integers(0, 1 << 62, 40)
    w = np.unique(np.concatenate([w, w ^ 1, w ^ 6, w ^ (1 << 40)]))
    rows = spark.createDataFrame([(int(x), int(x), 0) for x in w], "id long, w0 long, shingles long").withColumn("cell", F.array(F.bit_count("id")))
    want = {tuple(sorted((int(a), int(b)))) for a in w for b in w if a < b and int(a ^ b).bit_count() <= 3}
    for home, guests in ((8192, 131072), (3, 5)):
        links = tile_links(rows, ["w0", "shingles"], ball(1, 3), simhash._compare(1, 3, 3, 0), home, guests)
        got = {x["node"]: x["root"] for x in components.components(links).collect()}
        full = {x["node"]: x["root"] for x in components.components(spark.createDataFrame(sorted(want), "u long, v long")).collect()}
        assert got == full


def test_near_copies_by_similarity(spark):
    r = random.Random(4)
    words = lambda n: [f"w{r.randrange(5000)}" for _ in range(n)]
    a, b = words(300), words(300)
    texts = [" ".join(a), " ".join(a[:290] + words(5)), " ".join(b), " ".join(b[:150] + words(150)), "", None, "short", "short"]
    got = {x["id"]: x["component_id"] for x in simhash.near_copies(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert got == {0: 0, 1: 0, 2: 2, 3: 3, 4: 4, 5: 4, 6: 6, 7: 6}


def test_near_copies_are_copies_of_sets(spark):
    r = random.Random(14)
    words = lambda n: [f"w{r.randrange(5000)}" for _ in range(n)]
    base = [words(200) for _ in range(4)]
    texts = [" ".join(base[0]), " ".join(base[0] * 3), " ".join(base[1]), " ".join(base[1][:100] * 9 + base[1][100:])]
    for b in base[2:]:  # chains of edits on both sides of the limit
        for n in range(0, 24, 2):
            texts.append(" ".join(words(n) + b[n:]))
            texts.append(" ".join(b[:150] + words(1) + b[150 : 200 - n]))
    texts += ["a b c d e f g h", "a b c d e f g h i", "a b c d e f x", "junk " * 40, "junk " * 400]
    rows = list(enumerate(texts))
    sets = [set(simhash.shingle_set(t, 5).tolist()) for t in texts]
    top = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]) - 1e-9:
                top = [min(top[i], top[j]) if x in (top[i], top[j]) else x for x in top]
    got = {x["id"]: x["component_id"] for x in simhash.near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == dict(enumerate(top)) and got[1] == 0 and got[3] == 2 and got[len(texts) - 1] == len(texts) - 2
    u, v = simhash.similar_sets(np.arange(len(sets)), [np.array(sorted(x), np.uint64) for x in sets], 0.8)
    found = list(range(len(sets)))
    for a, b in zip(u.tolist(), v.tolist(), strict=True):
        found = [min(found[a], found[b]) if x in (found[a], found[b]) else x for x in found]
    assert found == top


def test_token_counts_equal_the_library(spark):
    from tokenizers import Tokenizer

    source = vocabulary("byte_bpe_50k.json")
    library = Tokenizer.from_buffer(source)
    r = random.Random(5)
    texts = ODD + ["".join(r.choice("abcéñ 's,.!\n\t12日x<|>") for _ in range(80)) for _ in range(300)]
    table = docs(spark, texts)
    got = sorted(((x["id"], x["n_bytes"], x["n_tokens"], x["over_limit"]) for x in tokens.token_counts(table, source, limit=20).collect()), key=str)
    want = sorted(((x["doc_id"], len((x["text"] or "").encode()), n := len(library.encode(x["text"] or "", add_special_tokens=False).ids), n > 20) for x in table.collect()), key=str)
    assert got == want


def test_counts_equal_the_library_at_all_white_space(monkeypatch):
    from tokenizers import Tokenizer

    source = vocabulary("byte_bpe_50k.json")
    library, counter = Tokenizer.from_buffer(source), words.TokenCounter(source)
    r = random.Random(16)
    draw = lambda letters, n: ["".join(r.choice(letters) for _ in range(r.randrange(n))) for _ in range(600)]
    texts = draw("ab ,'\n", 30) + draw("a \t\xa0\u2003\u3000\x85\x1c—“é", 20) + draw("Aé×÷ÿ1.9|<> '", 40) + ["x" * 300 + " " * 90 + "y", " ", "  ", "\n\n", "a ", " a", "a  b", "it's we'll 'tis ''s"]
    texts += [" ".join(r.choice(["river,", "Straße", "DON'T", "<|endoftext|>", "l'été!", "a.b", "...", "12,5", "|"]) for _ in range(40)) for _ in range(40)]
    want = [len(library.encode(t, add_special_tokens=False).ids) for t in texts]
    assert counter.counts(texts) == want and counter.counts(texts) == want and counter.counts([]) == [] and counter.counts([None, ""]) == [0, 0]
    monkeypatch.setattr(words, "_KEPT", 100)
    small = words.TokenCounter(source)
    assert [n for k in range(0, len(texts), 50) for n in small.counts(texts[k : k + 50])] == want


def test_word_ids_equal_the_library(monkeypatch):
    ids = words.WordIds(vocabulary("word_bpe_49k.json"))
    r = random.Random(6)
    texts = ODD + ["".join(r.choice("abcéñÉÜß× 's,.!\n\t12日xİ<|>÷ÿŒ\xa0\u0301-_") for _ in range(80)) for _ in range(300)]
    texts += [" ".join(r.choice(["Straße,", "ÉTUDE.", "naïve", "DON'T", "l'été!", "rock'n'roll", "a.b", "...", "x" * 70, "Ab" * 40 + ".", "|", "end.\"", "(see", "1st", "São-Paulo"]) for _ in range(60)) for _ in range(40)]
    want = [ids.library.encode(t or "", add_special_tokens=False).ids for t in texts]
    for _ in range(2):
        for t, got, ref in zip(texts, ids.ids(texts), want, strict=True):
            assert np.frombuffer(got, "<u4").tolist() == ref, t
    assert ids.ids([]) == [] and ids.ids([""]) == [b""]
    flat, ends = ids.arrays(["", "the end", ""], end_id=2)
    assert flat.tolist() == [2, *ids.library.encode("the end", add_special_tokens=False).ids, 2, 2] and ends.tolist() == [1, len(flat) - 1, len(flat)]
    monkeypatch.setattr(words, "_KEPT", 200)
    again = words.WordIds(vocabulary("word_bpe_49k.json"))
    for k in range(0, len(texts), 7):  # the table forgets and learns anew
        for t, got, ref in zip(texts[k : k + 7], again.ids(texts[k : k + 7]), want[k : k + 7], strict=True):
            assert np.frombuffer(got, "<u4").tolist() == ref, t
    assert len(again.hash) < len(ids.hash)
    first, second = words._TABLES
    monkeypatch.setattr(words, "_TABLES", np.stack([first & np.uint64(0xFF), second]))  # most words share a hash with another
    crowded = words.WordIds(vocabulary("word_bpe_49k.json"))
    for _ in range(2):
        for t, got, ref in zip(texts, crowded.ids(texts), want, strict=True):
            assert np.frombuffer(got, "<u4").tolist() == ref, t


def test_packing_is_whole_and_gapless(spark):
    source = vocabulary("word_bpe_49k.json")
    ids = words.WordIds(source)
    r = random.Random(7)
    texts = ODD + [" ".join(r.choice(["alpha", "beta", "of", "the"]) for _ in range(r.randrange(1, 200))) for _ in range(200)]
    table = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    rows = packing.pack(packing.pieces(table, source, 64, end_id=2), 64).collect()
    whole = {k: [*np.frombuffer(b, "<u4").tolist(), 2] for k, b in enumerate(ids.ids(texts))}
    cover, at = {k: 0 for k in whole}, {}
    for x in sorted(rows, key=lambda x: (x["doc_id"], x["start"])):
        part = whole[x["doc_id"]][x["start"] : x["start"] + x["length"]]
        assert x["start"] == cover[x["doc_id"]] and x["doc_tokens"] == len(whole[x["doc_id"]])
        assert x["ids_crc32"] == zlib.crc32(np.array(part, "<u4").tobytes())
        cover[x["doc_id"]] += x["length"]
        at.setdefault(x["sequence_id"], []).append((x["offset"], x["length"]))
    assert cover == {k: len(v) for k, v in whole.items()}
    assert sorted(at) == list(range(len(at)))
    for spans in at.values():
        end = 0
        for offset, length in sorted(spans):
            assert offset == end
            end += length
        assert end <= 64
    assert sum(map(len, whole.values())) / (64 * len(at)) > 0.97
    empty = packing.pack(packing.pieces(table.limit(0), source, 64, end_id=2), 64)
    assert empty.count() == 0


def test_pack_histogram_places_everything():
    r = random.Random(8)
    for _ in range(50):
        h = {r.randrange(1, 41): r.randrange(1, 30) for _ in range(r.randrange(0, 20))}
        packs = packing.pack_histogram(h, 40)
        assert all(sum(p) <= 40 and list(p) == sorted(p, reverse=True) for p, _ in packs)
        assert {n: sum(p.count(n) * k for p, k in packs) for n in h} == h


def fair_targets(words, weights, share, cap):
    """Targets by brute force: share out, cap, share the excess again."""
    target, free, left = [0.0] * len(words), list(range(len(words))), share * sum(words)
    while free:
        whole = sum(weights[k] for k in free)
        over = [k for k in free if left * weights[k] / whole > cap * words[k]]
        for k in over or free:
            target[k] = float(cap * words[k]) if over else left * weights[k] / whole
        if not over:
            break
        left -= sum(target[k] for k in over)
        free = [k for k in free if k not in over]
    return target


def test_mixing_meets_targets(spark):
    r = random.Random(9)
    texts = [" ".join("w" for _ in range(r.randrange(0, 60))) for _ in range(900)] + [None, "", "w " * 400]
    table = docs(spark, texts).withColumn("words", word_count("text"))
    same = [table.filter("doc_id = 7")] * 5 + [table.filter("doc_id is null")] * 90
    for x in same:
        table = table.unionByName(x)
    got = mixing.mix(table, "words", 1.5, 2.0, (5, 2, 1), leaf=64, fan_in=4)
    rows = got.collect()
    every = table.collect()
    assert sorted((str(x["doc_id"]), x["size"]) for x in rows) == sorted((str(x["doc_id"]), x["words"]) for x in every)
    sums, by = {}, {x["doc_id"]: x["source"] for x in every}
    for x in rows:
        assert x["taken"] == x["copies"] * x["size"] and x["taken"] in (0, x["size"], 2 * x["size"])
        s = sums.setdefault(by[x["doc_id"]], [x["source_size"], x["target"], 0, 0])
        s[2] += x["taken"]
        s[3] += x["size"]
    order = sorted(sums, key=lambda s: (s is None, s or ""))
    want = fair_targets([sums[s][3] for s in order], [(5, 2, 1)[k % 3] for k in range(len(order))], 1.5, 2.0)
    assert [sums[s][1] for s in order] == pytest.approx(want, rel=1e-12)
    assert all(size == words and abs(target - taken) <= 40 for size, target, taken, words in sums.values())
    again = mixing.mix(table.repartition(7), "words", 1.5, 2.0, (5, 2, 1), leaf=64, fan_in=4)
    assert sorted(map(str, rows)) == sorted(map(str, again.collect()))
    assert mixing.mix(table.limit(0), "words", 1.5, 2.0, (5, 2, 1)).count() == 0


def test_targets_of_many_sources(spark):
    r = random.Random(21)
    for words in ([10, 10, 100], [0, 5], [0, 0], [r.randrange(1, 1000) for _ in range(200)], [1, 1, 1, 1000]):
        named = [f"s{k:03d}" for k in range(len(words) - 1)] + [None]
        table = spark.createDataFrame(list(zip(named, words)), "source string, words long")
        got = {x["source"]: x["target"] for x in mixing.targets(table.repartition(3), 1.5, 2.0, (5, 2, 1)).collect()}
        want = fair_targets(words, [(5, 2, 1)[k % 3] for k in range(len(words))], 1.5, 2.0)
        assert [got[s] for s in named] == pytest.approx(want, rel=1e-9)


def test_many_rows_alike_are_dealt_out(spark):
    from pairweave.llm import common

    units = spark.createDataFrame([("a", common.ALIKE * 2 + 5), ("b", 1), ("c", 3)], "k string, n long")
    out = common.written_out(units, common.ALIKE * 2 + 5)
    got = {x["k"]: (x["count"], x["low"], x["high"], x["kinds"]) for x in out.groupBy("k").agg(F.count("*").alias("count"), F.min("at").alias("low"), F.max("at").alias("high"), F.count_distinct("at").alias("kinds")).collect()}
    assert got == {k: (n, 0, n - 1, n) for k, n in (("a", common.ALIKE * 2 + 5), ("b", 1), ("c", 3))}


def test_rounding_keeps_expected_fractions():
    r = np.random.default_rng(1)
    size, part = r.integers(1, 50, 30).astype(float), r.random(30)
    mean = np.zeros(30)
    for _ in range(4000):
        out = mixing.pivot(size, part, r.random(30))
        assert ((out > 0) & (out < 1)).sum() <= 1
        assert (size * out).sum() == pytest.approx((size * part).sum())
        mean += out
    assert np.abs(mean / 4000 - part).max() < 0.04
    size = np.concatenate([[400.0, 30.0], r.integers(1, 50, 60), [1.0, 2.0, 1.0]])
    base = np.arange(65) >= 2
    part = np.where(base, 0.3, [0.8, 0.1][:2] + [0.0] * 63)
    mean, off = np.zeros(65), []
    for _ in range(6000):
        out = mixing.last_pairs(size, part, r.random(65), base)
        assert set(out.tolist()) <= {0.0, 1.0}
        off.append(abs((size * out).sum() - (size * part).sum()))
        mean += out
    assert np.abs(mean / 6000 - part).max() < 0.03 and np.mean(off) < 3
    assert mixing.last_pairs(np.array([5.0]), np.array([0.5]), np.array([0.2]), np.array([True])).tolist() == [1.0]


def test_chat_round_trip(spark):
    said = ["\\### Assistant: </turn> ok", "", "a\\", "###", "<</turn>", "\\\\</turn", "### user: x</turn>\n### b: c", "日本", None]
    rows = [(k // 3, k % 3, ["user", "assistant", "sys: ### </turn>\\"][k % 3], t) for k, t in enumerate(said)] + [(None, None, None, None), (50, 1, "assistant", "x"), (50, 1, "assistant", "x")]
    table = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("formatted", F.lit("clash"))
    got = {x["conv_id"]: x for x in chat.digest(chat.format_conversations(table)).collect()}
    groups = {}
    for c, turn, role, text in rows:
        groups.setdefault(c, []).append((turn or 0, role or "", text or ""))
    assert set(got) == set(groups)
    for c, turns in groups.items():
        turns.sort()
        every = "".join(f"{a}\n{b}\n" for _, a, b in turns)
        trained = "".join(b for _, a, b in turns if a == "assistant")
        x = got[c]
        assert (x["n_turns"], x["turns_sha256"], x["loss_chars"], x["loss_sha256"]) == (len(turns), hashlib.sha256(every.encode()).hexdigest(), len(trained), hashlib.sha256(trained.encode()).hexdigest())
    assert chat.format_conversations(table.limit(0)).count() == 0


def test_template_language():
    render = chat.compile_template("{% set n = 1 + 2 %}{{ 'a' ~ n }}{% for x in xs %}{% if loop.first %}[{% elif x == 'b' %}<b>{% else %}{{ x | upper }}{% endif %}{% generation %}{{ x }}{% endgeneration %}{% endfor %}{# gone #}{{ missing.key }}{{ m['k'] if m else 'none' }}")
    assert render(xs=["a", "b", "c"], m={"k": 5}) == ("a3[a<b>bCc5", [(3, 4), (7, 8), (9, 10)])
    assert chat.fold(chat.parse("{{ 1 + 2 }}x{% if 1 > 2 %}no{% else %}yes{% endif %}{{ 'a' if true else b }}")) == [chat.Write(chat.Const("3xyesa"))]
    for bad in ("{% for x %}{% endfor %}", "{% if a %}", "{{ a(b) }}", "{{ a | nothing }}", "{% endfor %}", "{{ 'a' 'b' }}", "{% import os %}"):
        with pytest.raises(chat.TemplateError):
            chat.compile_template(bad)
    assert chat.compile_template("{{ a.__class__ }}{{ a.x }}")(a="text") == ("", [])


def test_personal_data_patterns():
    def slow(t):
        out = [("email", *m.span()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
        out += [("ip", *m.span()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(p) <= 255 for p in m[0].split("."))]
        for kind, pattern, low, high in (("card", r"[0-9]([\x20-]?[0-9])+", 13, 19), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]", 9, 15)):
            for m in re.finditer(pattern, t):
                d = re.sub("[^0-9]", "", m[0])
                if low <= len(d) <= high and (kind == "phone" or personal.luhn(d)):
                    out.append((kind, *m.span()))
        return out

    r = random.Random(10)
    texts = ["a@b@c.d.e 1.2.3.4.5.6.7.8.9 300.1.1.1 +1 (425) 555-9684 4644348398010899 4644-3483 9801 0899", "x" * 50_000 + "@", "1" * 50_000, ""] + ["".join(r.choice("ab@.12 -+(9%") for _ in range(70)) for _ in range(2000)]
    for t in texts:
        if len(t) < 1000:
            assert personal.base_spans(t) == slow(t)
        else:
            assert personal.base_spans(t) == []


def test_tagger_gradient_and_learning(spark):
    r = np.random.default_rng(0)
    m = personal.Tagger.fresh(4, 1)
    m.weights = {k: v.astype(np.float64) for k, v in m.weights.items()}
    x = r.integers(0, personal.ALPHABET, (2, 6))
    y = personal.tags([("phone", 2, 5)], 6)[None].repeat(2, 0)
    grad = m.gradient(x, y)[1]
    for k, w in m.weights.items():
        at = (int(x[0, 1]), 3) if k[0] == "x" else tuple(int(r.integers(s)) for s in w.shape)
        old, e = w[at], 1e-4
        w[at] = old + e
        up = m.gradient(x, y)[0]
        w[at] = old - e
        down = m.gradient(x, y)[0]
        w[at] = old
        assert (up - down) / (2 * e) == pytest.approx(grad[k][at], abs=2e-3)
    rows = [f"the of and to {k} word mail user{k}@mail{k % 9}.example.com or +1 (425) 555-{1000 + k} and more words here at 10.{k % 250}.3.4 now" for k in range(200)]
    table = docs(spark, ODD + rows)
    model = personal.train(personal.sample_texts(table), steps=60)
    tagged = personal.found_spans(rows[:50], model)
    base = [personal.base_spans(t) for t in rows[:50]]
    assert sum(len(set(a) & set(b)) for a, b in zip(tagged, base, strict=True)) > 0.8 * sum(map(len, base))
    got = {x["doc_id"]: x for x in personal.digest(personal.find_personal(table, model)).collect()}
    for x in table.collect():
        b = personal.base_spans(x["text"] or "")
        assert got[x["doc_id"]]["base_sha256"] == personal.sha(b)
        assert {f"{k}:{i}:{j}" for k, i, j in b} <= set(got[x["doc_id"]]["spans"].split(","))
    clean = personal.redact(table, model)
    assert clean.columns == table.columns and clean.filter("text LIKE '%@mail%'").count() == 0
    assert personal.train(["nothing here"]) is None
    assert personal.find_personal(table, None).count() == table.count()


def test_url_rules_and_models(spark):
    data = [(k, f"http://www.good{k % 7}.example.net/en/{k}") for k in range(40)] + [(100 + k, f"http://x.bad{k % 5}.net/casino/{k}") for k in range(40)]
    data += [(200, "https://other.com/casino/1"), (201, "https://good3.example.com/en/77"), (202, None), (203, ""), (204, "no scheme"), (205, "http://NET/x"), (206, "http://net"), (207, "ftp://a.net/?q"), (200, "https://other.com/casino/1")]
    table = spark.createDataFrame(data, "page_id long, url string").withColumn("host", F.lit("clash")).withColumn("row", F.lit(0))
    rules = (("net/", "block"), ("example.net/en/", "allow"), ("org/fr/", "allow"))
    got = [(x["page_id"], x["host"], x["path"], x["rule"], x["verdict"]) for x in urls.judge_urls(table, rules).collect()]
    assert len(got) == len(data)
    by = {g[0]: g[1:] for g in got}
    assert by[3] == ("www.good3.example.net", "/en/3", "example.net/en/", "allow")
    assert by[205] == ("net", "/x", "net/", "block")
    assert by[206][:3] == ("net", "", None) and by[207][:3] == ("a.net", "/", "net/")
    assert by[202][:3] == ("", "", None) and by[204][:3] == ("", "", None)
    assert by[200][3] == "block" and by[201][3] == "allow" 
    long = table.unionByName(spark.createDataFrame([(208, "http://é.org/fr/" + "y" * 30_000)], "page_id long, url string").withColumn("host", F.lit("clash")).withColumn("row", F.lit(0)))
    assert {x["page_id"]: x["rule"] for x in urls.judge_urls(long, rules).collect()}[208] == "org/fr/"
    assert urls.judge_urls(table.limit(0), rules).count() == 0
    assert {x["verdict"] for x in urls.judge_urls(table.filter("page_id = 200"), rules).collect()} <= {"allow", "block"}


def test_gram_scores_by_hand(spark):
    seen = spark.createDataFrame([("ab", 3, 1), ("ac", 1, 0), ("bb", 0, 2)], "gram string, yes int, no int")
    got = {x["gram"]: x["score"] for x in urls.gram_scores(seen, spark.createDataFrame([("ab",), ("zz",)], "gram string"), 1).collect()}
    unit = lambda c, kinds, rows, hit: (hit + kinds / urls.SYMBOLS) / (rows + kinds)
    yes0, no0 = unit("b", 2, 4, 3), unit("b", 1, 3, 3)
    yes1, no1 = (3 + 2 * yes0) / (4 + 2), (1 + 1 * no0) / (1 + 1)
    assert got["ab"] == pytest.approx(np.log(yes1 / no1))
    assert got["zz"] == pytest.approx(np.log((2 / urls.SYMBOLS / 6) / (1 / urls.SYMBOLS / 4)))


def test_quality_learns_and_scores_all(spark):
    r = random.Random(11)
    good = [" ".join(r.choice(["the", "river", "runs", "quietly.", "Over", "stones", "and", "moss,"]) for _ in range(r.randrange(30, 120))) for _ in range(150)]
    bad = [" ".join(r.choice(["BUY!!", "NOW!!", "$$$", "click|", "WIN!!"]) for _ in range(r.randrange(30, 120))) for _ in range(150)]
    table = docs(spark, ODD + good + bad)
    labels = spark.createDataFrame([(14 + k, int(k < 150), 0) for k in range(300)] + [(3, None, 0), (4, 7, 0)], "doc_id long, quality int, toxic int")
    model = quality.learn(table, labels)
    got = quality.rate(table, model, ["doc_id", "size", "text"], "score").collect()
    assert len(got) == table.count() and all(0 <= g["score"] <= 1 and g["size"] in ("y", None) for g in got)
    test = [(g["score"] >= 0.7, g["doc_id"] < 164) for g in got if g["doc_id"] is not None and 14 <= g["doc_id"] < 314 and quality.held_out(g["doc_id"])]
    assert sum(a == b for a, b in test) / len(test) > 0.95
    # the same by brute force: moments of all labelled texts that are not held out
    texts = {x["doc_id"]: x["text"] for x in table.collect() if x["doc_id"] is not None}
    moments = {}
    for c in (0, 1):
        x = np.array([quality.statistics(texts[14 + k]) for k in range(300) if int(k < 150) == c and not quality.held_out(14 + k)] )
        moments[c] = (float(len(x)), x.sum(0), x.T @ x)
    slow = quality.discriminant(moments)
    twice = texts[313]  # the last row is there twice, and so counts twice
    for g in got:
        want = slow.score(quality.statistics(g["text"])[None])[0]
        assert g["score"] == pytest.approx(want, abs=0.02), (g, twice)
    few = quality.learn(table, labels, rows=80)
    assert np.isfinite(few.means[0]).all() and few.means[0].tolist() != model.means[0].tolist()
    assert quality.rate(table, quality.learn(table, labels.limit(0)), ["doc_id"]).count() == table.count()
    assert quality.rate(table.limit(0), model, ["doc_id"]).count() == 0


def test_discriminant_is_the_normal_log_ratio():
    r = np.random.default_rng(12)
    d = len(quality.FEATURES)
    x0, x1 = r.normal(0, 1, (400, d)), r.normal(0.5, 1.3, (300, d))
    m = quality.discriminant({c: (float(len(x)), x.sum(0), x.T @ x) for c, x in ((0, x0), (1, x1))}, shrink=0.0)
    point = r.normal(0, 1, (5, d))
    got = m.log_ratio(point)
    z = (point - m.centre) / m.scale
    each = []
    for mean, factor in zip(m.means, m.factors, strict=True):
        cov = np.linalg.inv(factor.T @ factor)
        delta = z - mean
        each.append(-0.5 * np.einsum("ij,jk,ik->i", delta, np.linalg.inv(cov), delta) - 0.5 * np.linalg.slogdet(cov)[1])
    assert got == pytest.approx(each[1] - each[0] + np.log(301 / 401))


def test_stored_tables_are_read_again(spark):
    assert stored(spark.range(5)).count() == 5


BIG = [(1 << 53) + 1, None, (1 << 53) + 3, None, (1 << 62) + 1]


def test_ids_of_any_size_beside_nulls(spark):
    """Ids that no double can hold pass through every operator."""
    said = ["a b c d", "x", "mail a.b@c.de now", "", "the river runs"]
    table = spark.createDataFrame([(k, t, "s") for k, t in zip(BIG, said)], "doc_id long, text string, source string").coalesce(1)
    ids = lambda df, name="doc_id": sorted((str(x[name]) for x in df.collect()))
    want = sorted(map(str, BIG))
    assert ids(mixing.mix(table.withColumn("n", word_count("text")), "n", 1.5, 2.0, (5, 2, 1))) == want
    assert ids(packing.pack(packing.pieces(table, vocabulary("word_bpe_49k.json"), 64, 2), 64)) == want
    assert ids(quality.rate(table, quality.discriminant({0: (0.0, 0, 0), 1: (0.0, 0, 0)}), ["doc_id"])) == want
    assert ids(personal.find_personal(table, None)) == want
    assert ids(personal.redact(table, None)) == want
    assert ids(simhash.simhash_groups(table), "id") == want
    assert ids(simhash.near_copies(table), "id") == want
    assert ids(tokens.token_counts(table, vocabulary("byte_bpe_50k.json")), "id") == want
    assert ids(urls.judge_urls(table.selectExpr("doc_id page_id", "text url"), (("net/", "block"),)), "page_id") == want
    turns = table.select(F.col("doc_id").alias("conv_id"), F.lit(0).alias("turn"), F.lit("user").alias("role"), "text")
    assert ids(chat.digest(chat.format_conversations(turns)), "conv_id") == sorted({str(k) for k in BIG})
    named = table.select(F.col("doc_id").cast("string").alias("conv_id"), F.lit(0).alias("turn"), F.lit("user").alias("role"), "text")
    assert ids(chat.digest(chat.format_conversations(named)), "conv_id") == sorted({str(k) for k in BIG})


@pytest.mark.parametrize("parts", [1, 2, 4, 8])
def test_simhash_layouts_by_brute_force(spark, parts):
    r = np.random.default_rng(15)
    base = r.integers(0, 1 << 62, 30)
    w = [int(x) for x in base] + [int(x) ^ sum(1 << int(b) for b in r.choice(64, r.integers(1, 6), replace=False)) for x in base for _ in range(4)]
    w = [x - (1 << 64) if x >= 1 << 63 else x for x in {y % (1 << 64) for y in w}]
    bits = 64 // parts
    cell = [F.bit_count(F.shiftrightunsigned("id", k * bits).bitwiseAND(F.lit((1 << bits) - 1 if bits < 64 else -1))) for k in range(parts)]
    rows = spark.createDataFrame([(x, x, 0) for x in w], "id long, w0 long, shingles long").withColumn("cell", F.array(*cell))
    from pairweave.llm.tiles import ball, tile_links

    want = {tuple(sorted((a, b))) for a in w for b in w if a < b and ((a ^ b) % (1 << 64)).bit_count() <= 3}
    links = tile_links(rows, ["w0", "shingles"], ball(parts, 3), simhash._compare(1, 3, 3, 0), 7, 11)
    got = {x["node"]: x["root"] for x in components.components(links).collect()}
    assert got == {x["node"]: x["root"] for x in components.components(spark.createDataFrame(sorted(want), "u long, v long")).collect()}


def test_added_spans_on_held_out_variants():
    """Personal data in forms that the patterns miss, on texts that the tagger has not seen: precision and recall of what it adds."""
    r = random.Random(30)
    names = ["ann.lee", "j.roe", "maria_k", "x.y", "sam7"]
    fill = lambda: " ".join(r.choice(["the", "call", "on", "order", "no", "of", "and", "at", "room", "year"]) for _ in range(r.randrange(3, 12)))

    def card(gap):
        while not personal.luhn(c := "4" + "".join(r.choice("0123456789") for _ in range(15))):
            pass
        return gap.join(c[k : k + 4] for k in range(0, 16, 4))

    def phone(gap, lead):
        return f"{lead}({r.randrange(200, 999)}) {r.randrange(200, 999)}{gap}{r.randrange(1000, 9999)}"

    plain = [lambda: f"{r.choice(names)}@mail{r.randrange(9)}.example.com", lambda: ".".join(str(r.randrange(256)) for _ in range(4)), lambda: card(" "), lambda: phone("-", f"+{r.randrange(1, 99)} ")]
    train = [f"{fill()} {r.choice(plain)()} {fill()} {r.randrange(1900, 2030)} {fill()} {r.choice(plain)()} {fill()}" for _ in range(700)]
    model = personal.train(train, steps=160)
    hidden = [lambda: ("phone", phone("-", "")), lambda: ("phone", phone(".", "")), lambda: ("card", card("_")), lambda: ("card", card("."))]
    noise = [lambda: str(r.randrange(1900, 2030)), lambda: f"{r.randrange(100)}.{r.randrange(100)}", lambda: f"{r.randrange(10)}-{r.randrange(10)}", lambda: f"v{r.randrange(9)}.{r.randrange(9)}.{r.randrange(9)}"]
    added = right = whole = 0
    for _ in range(400):
        kind, said = r.choice(hidden)()
        before = f"{fill()} {r.choice(noise)()} {fill()} "
        text = f"{before}{said} {fill()} {r.choice(noise)()} {fill()}"
        base, spans = (x[0] for x in personal.all_spans([text], model))
        truth = (len(before), len(before) + len(said))
        more = [s for s in spans if s not in base]
        added += len(more)
        right += sum(k == kind and a < truth[1] and b > truth[0] for k, a, b in more)
        whole += any(k == kind and (a, b) == truth for k, a, b in spans)
    print("added", added, "right", right, "whole", whole)
    assert right >= 0.9 * added and right >= 0.5 * 400


def test_reconcile_by_brute_force():
    r = random.Random(31)
    text = "".join(r.choice("0123456789. +") for _ in range(4000))
    for _ in range(30):
        cut = sorted(r.sample(range(4000), 200))
        more = [("phone", a, b) for a, b in zip(cut[::2], cut[1::2])]
        base = [("ip", a, a + r.randrange(1, 40)) for a in r.sample(range(3900), 30)]
        slow = list(base)
        for kind, a, b in more:
            said = text[a:b]
            a, b = a + len(said) - len(said.lstrip()), b - (len(said) - len(said.rstrip()))
            if a < b and personal.plausible(kind, text[a:b]) and not any(a < z and b > s for _, s, z in base):
                slow.append((kind, a, b))
        assert personal.reconcile(text, base, more) == sorted(slow, key=lambda s: (personal.KINDS.index(s[0]), s[1]))


def test_training_texts_are_found_where_they_are_rare(spark):
    rows = [(None if k % 2 else k, "no such thing here" if k % 50 else f"mail me{k}@x.org") for k in range(5000)]
    got = personal.sample_texts(spark.createDataFrame(rows, "doc_id long, text string"), rows=60)
    assert len(got) == 60 and all("@" in t for t in got)
    many = personal.sample_texts(spark.createDataFrame([(None, f"a{k % 40}@x.org {k}") for k in range(3000)], "doc_id long, text string"), rows=100)
    assert len(many) == 100 == len(set(many))
    assert personal.sample_texts(spark.createDataFrame([], "doc_id long, text string")) == []


def test_packing_of_rows_alike(spark):
    source = vocabulary("word_bpe_49k.json")
    rows = [(None, "the same words in every row", "s")] * 300 + [(5, "the same words in every row", "s")] * 20
    table = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = packing.pack(packing.pieces(table, source, 64, 2), 64).collect()
    assert len(got) == 320 and len({(x["sequence_id"], x["offset"]) for x in got}) == 320
    assert sum(x["doc_id"] is None for x in got) == 300
