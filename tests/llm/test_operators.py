"""Each operator on small tables with nulls, empty and long texts, ties, repeated rows, no rows and clashing columns, against plain Python."""

import hashlib
import itertools
import math
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from segsieve.llm import common, components, decontaminate, line_dedup, media, near_dup, packing, preference, quality, sharding, shingles, tokens, toxicity

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon phi chi psi omega".split()


def prose(rng, n):
    return " ".join(rng.choice(WORDS) + str(rng.randint(0, 99)) for _ in range(n))


def rows(*texts):
    return [(i, t, "en", "s" + str(i % 3) if i % 4 else None, len(t) if t is not None else None) for i, t in enumerate(texts)]


def docs_of(spark, data):
    return spark.createDataFrame(data, DOCS)


ODD = [None, "", " \n\t ", "One", "one two", "Ünï çödé “quoted” text", "x" * 200_000, "a b c " * 30_000]


@pytest.fixture(scope="module")
def odd(spark):
    extra = "found string, score int, mark string, gone string, id string, tokens int, lines int"
    data = [(*r, "f", 1, "m", "g", "i", 2, 3) for r in rows(*ODD, *ODD[:5])]
    data += [(None, "no id here at all", "en", None, 1, "f", 1, "m", "g", "i", 2, 3)] * 2
    return spark.createDataFrame(data, f"{DOCS}, {extra}")


# ---- 1 ---------------------------------------------------------------------------------------------------------------------


def words_of(text):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")))


def brute_hits(text, items, width=13):
    w, hit, found = words_of(text), set(), set()
    for item, passage in items:
        v = words_of(passage)
        k = min(width, len(v))
        windows = {tuple(v[i : i + k]) for i in range(len(v) - k + 1)} if k else set()
        for i in range(len(w) - k + 1):
            if tuple(w[i : i + k]) in windows:
                hit.update(range(i, i + k))
                found.add(str(item))
    return len(w), len(hit), found


def test_decontamination(spark, odd):
    rng = random.Random(1)
    items = [(i, prose(rng, n)) for i, n in enumerate([40, 13, 12, 5, 1, 30])] + [(6, ""), (7, None), (8, "çödé")]
    held = [" ".join(items[0][1].split()[3:25]), items[2][1].upper().replace(" ", ", "), f"x {items[1][1]}! y {items[1][1]}", items[3][1] + "z", prose(rng, 300)]
    data = rows(*[f"{prose(rng, n)} {h} {prose(rng, n)}" for h in held for n in (0, 20, 400)])
    docs, bench = docs_of(spark, data), spark.createDataFrame(items, "item_id long, text string")
    got = {r.doc_id: r for r in decontaminate.report(docs, bench).collect()}
    for i, text, *_ in data:
        n, hit, found = brute_hits(text, items)
        assert (got[i].n_words, got[i].n_hit, got[i].n_items) == (n, hit, len(found))
        assert got[i].items_sha256 == hashlib.sha256(",".join(sorted(found)).encode()).hexdigest()
        assert got[i].contaminated == (hit > 0 and 20 * hit >= n)
    small = {r.doc_id: r.found for r in decontaminate.decontaminate(docs, bench, block_bytes=50).collect()}
    for r in decontaminate.decontaminate(docs, bench).collect():
        assert small[r.doc_id] == r.found  # several automata, one result
        text = data[r.doc_id][1]
        assert all(len(words_of(text[s.start : s.end])) == h.last - h.first + 1 for s, h in zip(r.found.spans, r.found.hit_words, strict=True))
    nameless = spark.createDataFrame([(None, items[0][1]), (3, items[3][1])], "item_id long, text string")
    for r in decontaminate.report(docs, nameless).collect():
        assert (r.n_words, r.n_hit) == brute_hits(data[r.doc_id][1], [(0, items[0][1]), (3, items[3][1])])[:2] and r.n_items <= 1
    with pytest.raises(ValueError):
        decontaminate.decontaminate(odd, bench)
    assert decontaminate.clean(odd, bench).columns == odd.columns
    assert decontaminate.report(odd, bench.limit(0)).where("contaminated").count() == 0
    assert decontaminate.report(odd.limit(0), bench).count() == 0
    assert decontaminate.report(odd, bench).count() == odd.count()


# ---- 2 ---------------------------------------------------------------------------------------------------------------------


def test_media(spark, odd, tmp_path):
    folder = str(tmp_path / "archives")
    got = media.media_report(odd, folder).collect()
    assert len(got) == odd.count()
    want = sorted((r.doc_id is None, r.doc_id or 0, hashlib.sha256(media.padded((r.text or "").encode())).hexdigest()) for r in odd.collect())
    assert sorted((r.doc_id is None, r.doc_id or 0, r.payload_sha256) for r in got) == want
    by_payload = {}
    for r in got:
        assert r.payload_bytes % 576 == 0 and r.payload_bytes >= max(576, r.n_bytes)
        assert by_payload.setdefault(r.payload_sha256, (r.media_sha256, r.feature, r.tail_crc32)) == (r.media_sha256, r.feature, r.tail_crc32)
    texts = {(r.doc_id, len((r.text or "").encode())): (r.text or "").encode() for r in odd.collect()}
    for r in got:
        raw = texts[r.doc_id, r.n_bytes]
        payload = raw + b"\xff" * (max(576, -(-len(raw) // 576) * 576) - len(raw))
        lines = b"".join(b"\0" + payload[k : k + 576] for k in range(0, len(payload), 576))
        parts = [(b"IHDR", (576).to_bytes(4, "big") + (len(payload) // 576).to_bytes(4, "big") + bytes([8, 0, 0, 0, 0])), (b"IDAT", zlib.compress(lines, 1)), (b"IEND", b"")]
        image = b"\x89PNG\r\n\x1a\n" + b"".join(len(b).to_bytes(4, "big") + k + b + zlib.crc32(k + b).to_bytes(4, "big") for k, b in parts)
        assert (r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]))
        assert (r.media_bytes, r.media_sha256) == (len(image), hashlib.sha256(image).hexdigest())
        mean = sum(payload) / len(payload)
        deviation = math.sqrt(sum((b - mean) ** 2 for b in payload) / len(payload))
        shares = [payload.count(b) / len(payload) for b in set(payload)]
        size = len(payload) // 72
        sums = [sum(payload[k * size : (k + 1) * size]) for k in range(72)]
        steps = sum((sums[9 * i + j + 1] > sums[9 * i + j]) << (63 - 8 * i - j) for i in range(8) for j in range(8))
        want = f"mean={mean:.4f};sd={deviation:.4f};bits={-sum(s * math.log2(s) for s in shares) + 0.0:.4f};steps={steps:016x}"
        assert r.feature.replace("bits=-0.0000", "bits=0.0000") == want.replace("bits=-0.0000", "bits=0.0000")
    assert media.media_report(odd.limit(0), str(tmp_path / "none")).count() == 0
    with pytest.raises(TypeError):
        media.media_report(odd.selectExpr("cast(doc_id as string) doc_id", "text"), str(tmp_path / "text-ids"))
    files = "\n".join(f"a{k}|{10**9}" for k in range(1000))
    planned = media.MemberReader({"archives": files, "range_bytes": "100"}).partitions()
    assert len(planned) <= media.MOST_RANGES + 1000 and sum(r.end - r.start for p in planned for r in p.parts) == 10**12
    small = media.MemberReader({"archives": "\n".join(f"a{k}|10" for k in range(1000)), "range_bytes": "100"}).partitions()
    assert len(small) == 100 and media.MemberReader({"archives": ""}).partitions() == [media.Ranges([])]


def test_media_ranges_and_retries(spark, tmp_path):
    import zipfile

    payloads = [(i, bytes([i % 251]) * (i * 37 % 3000)) for i in range(300)]
    manifest = media.store(spark.createDataFrame(payloads, "doc_id long, payload binary").repartition(3), str(tmp_path), archive_bytes=5_000)
    assert len(manifest) > 3 and sum(m[1] for m in manifest) == 300
    for uri, n, size in manifest:
        with zipfile.ZipFile(uri) as z:  # any reader of archives can open them
            assert z.testzip() is None and len(z.namelist()) == n
    got = media.read_members(spark, manifest, range_bytes="1500").collect()
    assert sorted(media.from_image(bytes(r.data)) for r in got) == sorted(media.padded(p) for _, p in payloads)

    class Flaky:
        """The first read of each stretch is harmed, single members come whole at the second try."""

        def __init__(self, raw):
            self.raw, self.seen = raw, set()

        def read_at(self, n, at):
            if (n, at) in self.seen:
                return self.raw[at : at + n]
            self.seen.add((n, at))
            harmed = bytearray(self.raw[at : at + n])
            harmed[len(harmed) // 2] ^= 255
            return bytes(harmed)

    uri, n, size = manifest[0]
    raw = open(uri, "rb").read()
    import pyarrow as pa

    every = media.directory(pa.BufferReader(raw), size)
    ends = dict(zip([m.at for m in every], [*[m.at for m in every[1:]], size], strict=True))
    out = list(media.members(Flaky(raw), every, ends, 3, 4096))
    assert [m for m, _, _ in out] == every and all(d is not None for _, d, _ in out) and any(k for _, _, k in out)
    broken = bytearray(raw)
    broken[every[1].at + 60] ^= 255
    out = list(media.members(pa.BufferReader(bytes(broken)), every, ends, 2, 1 << 20))
    assert [d is None for _, d, _ in out] == [k == 1 for k in range(n)]


# ---- 3 ---------------------------------------------------------------------------------------------------------------------


def test_sharding(spark, odd):
    rng = random.Random(2)
    data = [(i, prose(rng, rng.randint(0, 30)), "en", "hot" if i % 3 else f"s{i % 7}", 0) for i in range(1000)]
    got = sharding.shards(docs_of(spark, data)).collect()
    assert sorted(r.doc_id for r in got) == list(range(1000))
    shards = {}
    for r in got:
        text = data[r.doc_id][1].encode()
        assert (r.size, r.text_crc32, r.law, r.grown_shard) == (len(text) + 8, zlib.crc32(text), "rows", None)
        shards.setdefault(r.shard, []).append(r)
    sizes = [len(v) for v in shards.values()]
    assert len(shards) == 24 and max(sizes) - min(sizes) <= 1
    for v in shards.values():
        assert sorted(r.slot for r in v) == list(range(len(v)))
        assert abs(sum(r.source == "hot" for r in v) / len(v) - 0.666) < 0.06
    again = {r.doc_id: (r.shard, r.slot) for r in sharding.shards(docs_of(spark, data).repartition(7)).collect()}
    assert again == {r.doc_id: (r.shard, r.slot) for r in got}
    assert sharding.shards(odd).count() == odd.count() and sharding.shards(odd.limit(0)).count() == 0


# ---- 4 ---------------------------------------------------------------------------------------------------------------------


def brute_sets(data, width):
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    sets = {}
    for i, text, *_ in data:
        w = [x for x in re.split(r"[\x20\x09-\x0D]+", (text or "").translate(lower)) if x]
        sets[i] = frozenset(tuple(w[k : k + width]) for k in range(len(w) - width + 1)) if len(w) >= width else frozenset([tuple(w)] if w else [])
    return sets


def brute_components(data, width, num, den):
    sets = brute_sets(data, width)
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in itertools.combinations(sorted(sets), 2):
        x, y = sets[a], sets[b]
        common = len(x & y)
        if x and y and den * common >= num * (len(x) + len(y) - common):
            p, q = find(a), find(b)
            root[max(p, q)] = min(p, q)
    return {i: (len(sets[i]), find(i)) for i in sets}


@pytest.mark.parametrize("width,num,den", [(3, 9, 10), (5, 4, 5)])
def test_near_duplicates(spark, width, num, den):
    rng = random.Random(3)
    texts = [prose(rng, rng.randint(0, 60)) for _ in range(60)] + ["", None, " ", "one", "One", "one two", "one two"]
    base = prose(rng, 120).split()
    for k in range(120):  # a group beyond FEW, most of whose pairs are just below or above the threshold
        copy = list(base)
        for _ in range(k % 5):
            copy[rng.randrange(len(copy))] = "changed" + str(rng.randint(0, 999))
        texts.append(" ".join(copy))
    texts += [f"{prose(rng, 30)} {' '.join(base[:40])} {prose(rng, 30)}" for _ in range(40)]  # one passage in unlike documents
    texts += [texts[5]] * 30 + ["a b c " * 2000, "A  b\nc " * 2000]
    data = rows(*texts)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_dup.near_duplicates(docs_of(spark, data), width, num, den).collect()}
    assert got == brute_components(data, width, num, den)


def test_near_duplicates_by_other_ways(spark, monkeypatch):
    """Names that clash, tables beyond the bounds, tokens put last by exact counts, and the whole join: all give the same components."""
    rng = random.Random(23)
    base, other = prose(rng, 100).split(), prose(rng, 90).split()
    texts = [prose(rng, rng.randint(0, 40)) for _ in range(40)] + [""]
    for k in range(150):
        copy = list(base if k % 3 else other)
        for _ in range(k % 4):
            copy[rng.randrange(len(copy))] = "changed" + str(rng.randint(0, 99))
        texts.append(" ".join(copy))
    texts += texts[-20:] + [f"{prose(rng, 8)} {' '.join(base[:12])} {prose(rng, 8)}" for _ in range(60)]
    data = rows(*texts)
    docs, want = docs_of(spark, data), brute_components(data, 3, 9, 10)

    def same():
        return {r.doc_id: (r.n_shingles, r.component_id) for r in near_dup.near_duplicates(docs).collect()} == want

    sets = brute_sets(data, 3)
    members, links = near_dup.all_links(docs)
    of = {r.doc_id: (r["class"], r.n_links) for r in members.collect()}
    different = {sets[i] for i in sets if sets[i]}
    number = {x: sum(x != y and 10 * len(x & y) >= 9 * len(x | y) for y in different) for x in different}
    assert all(of[i] == (None, 0) if not sets[i] else of[i][1] == number[sets[i]] for i in sets)
    assert links.count() == sum(number.values()) // 2 and len({c for c, _ in of.values()}) == len(different) + 1
    monkeypatch.setattr(near_dup, "KEY_BITS", 5)
    monkeypatch.setattr(near_dup, "SENT_ROWS", 0)
    monkeypatch.setattr(near_dup, "COMPARISONS", 0)
    monkeypatch.setattr(components, "HUB", 3)
    assert same()


def test_near_duplicates_odd(spark, odd):
    got = near_dup.near_report(odd).collect()
    assert len(got) == odd.count()
    assert all(r.component_id == r.doc_id for r in got if r.n_shingles == 0)
    assert [r.component_id for r in got if r.doc_id is None] == [None, None]
    same = odd.unionByName(odd.where("doc_id = 6")).unionByName(odd.where("doc_id = 6").selectExpr("doc_id", "'y z a b c' as text", *odd.columns[2:]))
    one = near_dup.one_of_each(same).persist()
    assert one.columns == odd.columns and one.count() == 13
    assert one.where("doc_id is null").count() == 1 and one.where("doc_id = 6").count() == 2


def test_shingles_by_stretches(monkeypatch):
    rng = random.Random(4)
    text = prose(rng, 3000).encode()
    whole = shingles.shingles(text)
    monkeypatch.setattr(shingles, "STRETCH", 100)
    assert (shingles.shingles(text) == whole).all() and len(whole) == len({tuple(text.split()[i : i + 3]) for i in range(2998)})


def test_pieces():
    for n in (0, 1, 255, 256, 257, 5000):
        tokens = np.unique(shingles.mixed(np.arange(n, dtype=np.uint64)))
        bits, parts = near_dup.pieces_of(tokens)
        assert (np.concatenate([p for _, p in parts]) == tokens).all() and all((p >> np.uint64(64 - bits) == k).all() for k, p in parts if bits)
        assert max(map(len, (p for _, p in parts))) <= 2 * near_dup.PIECE


def test_components(spark):
    rng = random.Random(5)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(170)] + [(1000 + i, 1001 + i) for i in range(60)]
    root = {v: v for e in edges for v in e}
    for _ in range(400):
        for a, b in edges:
            root[a] = root[b] = min(root[a], root[b])
    got = {r.v: r.label for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == root
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0


# ---- 5 and 6 ----------------------------------------------------------------------------------------------------------------


def labelled(spark, kind, n=700):
    rng = random.Random(6)
    data, labels = [], []
    for i in range(n):
        bad = rng.random() < 0.25
        text = prose(rng, rng.randint(20, 80))
        if kind == "toxic" and bad:
            w = text.split()
            for _ in range(4):
                w.insert(rng.randrange(len(w)), rng.choice(["idiot", "zorkish", "zorkful"]))
            text = " ".join(w)
        elif kind == "quality" and bad:
            text = " ".join(x + rng.choice(["%%%", "###", "!!"]) for x in text.upper().split())
        data.append((i, text, "en", "s", len(text)))
        labels.append((i, 0 if bad and kind == "quality" else 1, int(bad)))
    return docs_of(spark, data), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")


@pytest.mark.parametrize("kind,report,label", [("toxic", toxicity.toxicity_report, "toxic"), ("quality", quality.quality_report, "quality")])
def test_classifiers(spark, kind, report, label):
    docs, labels = labelled(spark, kind)
    got = report(docs, labels).join(labels, "doc_id").toPandas()
    assert (got.held_out == got.doc_id.map(lambda i: zlib.crc32(str(i).encode()) % 5 == 0)).all()
    assert got.score.between(0, 1).all() and ((got.score >= (0.5 if kind == "toxic" else 0.3)) == (got.predicted == 1)).all()
    assert (got[got.held_out].predicted == got[got.held_out][label]).mean() > 0.97
    first = got.set_index("doc_id").score
    second = report(docs.repartition(5), labels).toPandas().set_index("doc_id").score
    assert (first - second[first.index]).abs().max() < 1e-9


@pytest.mark.parametrize("report", [toxicity.toxicity_report, quality.quality_report])
def test_classifiers_odd(spark, odd, report):
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    one_class = spark.createDataFrame([(3, 1, 1), (4, 1, 1), (None, 0, 0), (5, None, None)], "doc_id long, quality int, toxic int")
    for labels in (none, one_class):
        got = report(odd, labels).collect()
        assert len(got) == odd.count() and all(0 <= r.score <= 1 for r in got)
    assert report(odd.limit(0), one_class).count() == 0
    assert quality.accepted(odd, one_class).columns == odd.columns


def test_trees_and_staircase():
    rng = np.random.default_rng(1)
    x = rng.normal(size=(2000, 4))
    y = ((x[:, 0] > 0) ^ (x[:, 1] > 0.5)).astype(float)
    model = toxicity.grow(x, y)
    assert ((model.score(x) > 0.5) == y).mean() > 0.97
    p, v = toxicity.staircase(rng.random(500), (rng.random(500) < 0.3).astype(float))
    assert (np.diff(v) >= 0).all() and (np.diff(p) > 0).all()


def test_hidden_words_and_dual_descent():
    plain, hidden = (toxicity.features(x, toxicity.Stems()) for x in (b"you are an idiot", b"you are an 1d10t or an id*iot"))
    assert (plain[1], plain[6], plain[4]) == (1, 0, 1 / 4) and (hidden[1], hidden[6]) == (0, 2)
    for text, n in ((b"you id!ot here now", 1), (b"i.d.i.o.t", 1), (b"1d!ot", 1), (b"you|d|ot m0r0n. ~l~o~s~e~r~", 2), (b"an idiot! trash.", 0), (b"3 of 4 - $5 a.m. x#y e=mc", 0), (b"", 0)):
        assert toxicity.features(text, toxicity.Stems())[6] == n, text
    rows_ = [np.array([0, 1]), np.array([0, 2]), np.array([0, 1, 3]), np.array([0, 2, 4])]
    w, b = quality.descend(rows_, np.array([1.0, -1.0, 1.0, -1.0]), np.ones(quality.PLACES), 1.0, 100)
    assert w[1] > 0 > w[2]


def test_toxic_features_against_plain_python():
    rng = random.Random(30)
    stems = frozenset([b"zork", b"blub|"])
    learnt = toxicity.Stems(stems)
    pool = ["idiot", "zorkish", "blub", "blubber", "you", "YOU", "Ünï", "waaay", "the the", "end.", "m0ron", "!!", "#%", "fine, then", "tu"]
    for _ in range(60):
        text = " ".join(rng.choice(pool) for _ in range(rng.randint(0, 25)))
        raw = text.encode()
        words = re.findall(rb"[a-z\x80-\xff]+", re.sub(rb"[A-Z]", lambda m: m[0].lower(), raw))
        n, size = max(1, len(words)), max(1, len(raw))
        plain = [w in toxicity.LEXICON for w in words]
        own = [w.startswith(b"zork") or w == b"blub" for w in words]
        near = sum((a or b) and any(x in toxicity.SECOND for x in words[max(0, i - 5) : i + 6]) for i, (a, b) in enumerate(zip(plain, own, strict=True)))
        hidden = raw.split().count(b"m0ron")
        capitals, letters = sum(65 <= b <= 90 for b in raw), sum(65 <= b <= 90 or 97 <= b <= 122 or b >= 128 for b in raw)
        again = len(re.findall(rb"([A-Za-z])\1\1", raw))
        want = [sum(plain) / n, sum(plain), sum(own) / n, sum(own), near / n, hidden / n, hidden, capitals / max(1, letters), raw.count(b"!") / size, sum(raw.count(c) for c in (b",", b".", b":", b";", b"?")) / size]
        want += [sum(raw.count(c) for c in (b"#", b"$", b"%", b"&", b"*", b"@", b"^", b"|", b"~")) / size, again / n, sum(a == b for a, b in zip(words, words[1:], strict=False)) / n, sum(w in toxicity.SECOND for w in words) / n, np.log1p(len(words))]
        assert np.allclose(toxicity.features(raw, learnt), want), text


def test_isotonic_steps_against_the_minimax_formula():
    rng = np.random.default_rng(31)
    p, y = rng.random(60), (rng.random(60) < 0.4).astype(float)
    order = np.argsort(p)
    z = y[order]
    fitted = [max(min(z[i : j + 1].mean() for j in range(k, 60)) for i in range(k + 1)) for k in range(60)]
    blocks = [(v, [i for i in range(60) if fitted[i] == v]) for v in sorted(set(fitted))]
    centres, heights = toxicity.staircase(p, y)
    assert np.allclose(centres, [p[order][rows_].mean() for _, rows_ in blocks])
    assert np.allclose(heights, np.maximum.accumulate([(v * len(rows_) + 0.5) / (len(rows_) + 1) for v, rows_ in blocks]))


def test_first_split_against_every_split():
    rng = np.random.default_rng(32)
    x = rng.integers(0, 9, (300, 3)).astype(float)
    y = (x[:, 1] + rng.normal(0, 2, 300) > 5).astype(float)
    model = toxicity.grow(x, y, n_trees=1, depth=1)
    g, h = y.mean() - y, np.full(300, y.mean() * (1 - y.mean()))

    def gain(k, t):
        left = x[:, k] <= t
        return sum(g[m].sum() ** 2 / (h[m].sum() + 1) for m in (left, ~left))

    best = max(((gain(k, t), k, t) for k in range(3) for t in range(8)), key=lambda v: v[0])
    assert (model.feature[0][0], model.limit[0][0]) == best[1:]
    left = x[:, best[1]] <= best[2]
    assert np.allclose(model.leaf[0], [-0.15 * g[m].sum() / (h[m].sum() + 1) for m in (left, ~left)])


def test_quality_indicators_against_plain_python(monkeypatch):
    def brute(raw):
        seen = set(raw)
        seen |= {((a << 8 | b) * 2654435761 % 2**32) >> 16 for a, b in zip(raw, raw[1:], strict=False)}
        for a, b, c in zip(raw, raw[1:], raw[2:], strict=False):
            three = ((a << 16 | b << 8 | c) * 2246822519 % 2**32) ^ 0x9E3779B9
            seen.add((three * 3266489917 % 2**32) >> 16)
        words = raw.split()
        same = sum(a == b for a, b in zip(words, words[1:], strict=False))
        return sorted(seen | ({256 + k for k in range(8 * same // max(1, len(words) - 1) + 1)} if same else set()))

    rng = random.Random(33)
    texts = [b"", b"a", b"ab", b"a a a b"] + [prose(rng, 40).encode() + b" x x" * rng.randint(0, 3) for _ in range(20)]
    for size in (1 << 20, 16):
        monkeypatch.setattr(quality, "STRETCH", size)
        monkeypatch.setattr(quality.by_stretch, "__defaults__", (size,))
        assert all(quality.indicators(t).tolist() == brute(t) for t in texts)


def test_quality_fit_against_a_plain_solver():
    """Ratios from counts; the dual solution against projected gradient steps on the whole dual."""
    rng = np.random.default_rng(34)
    rows_ = [np.flatnonzero(rng.random(30) < (0.3 + 0.3 * (k % 2) * (np.arange(30) < 8))) for k in range(40)]
    y = np.array([1.0 if k % 2 else -1.0 for k in range(40)])
    p, q = (1 + np.bincount(np.concatenate([r for r, s in zip(rows_, y, strict=True) if s == sign]), minlength=quality.PLACES) for sign in (1, -1))
    ratio = np.log((p / p.sum()) / (q / q.sum()))
    x = np.zeros((40, 31))
    for k, r in enumerate(rows_):
        x[k, r], x[k, 30] = ratio[r] / np.sqrt(max(1, len(r))), 1.0
    gram = (x @ x.T) * np.outer(y, y)
    alpha = np.zeros(40)
    for _ in range(200_000):
        alpha = np.clip(alpha - 0.02 * (gram @ alpha - 1), 0, 1.0)
    want = (alpha * y) @ x
    w, b = quality.descend(rows_, y, ratio, 1.0, 20_000)

    def loss(w, b):
        return (w @ w + b * b) / 2 + sum(max(0.0, 1 - s * (v @ w + b)) for s, v in zip(y, x[:, :30], strict=True))

    assert abs(loss(w[:30], b) - loss(want[:30], want[30])) < 1e-3 * loss(want[:30], want[30])
    model = quality.fit(rows_, (y > 0).astype(int), np.zeros(40, int), epochs=20_000)
    own = (0.75 * np.abs(w).mean() + 0.25 * w) * ratio
    assert np.allclose(model.weights, own, atol=1e-6) and abs(model.bias - 0.25 * b) < 1e-6


# ---- 7 ---------------------------------------------------------------------------------------------------------------------


def brute_pairs(said, other):
    """pair_id to (prompt turns, prompt, chosen, rejected, spans of both); `other` gives each conversation's replacing text."""
    convs = {}
    for c, t, r, x in said:
        if c is not None:
            convs.setdefault(c, []).append((-1 if t is None else t, r or "", x or ""))
    out = {}
    for c, mine in convs.items():
        last = max((r == "assistant", t, r, x) for t, r, x in mine)[1:]
        theirs = [(t, r, other[c] if (t, r, x) == last else x) for t, r, x in mine]
        turns = sorted({t for t, _, _ in mine})
        fork = next((t for t in turns if sorted(x for x in mine if x[0] == t) != sorted(x for x in theirs if x[0] == t)), None)

        def shown(rows, keep):
            text, spans = "", []
            for _, s, r in sorted((t, f"<|{r}|>\n{x}<|end|>\n", r) for t, r, x in rows if keep(t)):
                if r == "assistant":
                    spans.append((len(text) + len(r) + 5, len(text) + len(s)))
                text += s
            return text, spans

        prompt = shown(mine, lambda t: fork is None or t < fork)[0]
        (a, x), (b, y) = (shown(rows, lambda t: fork is not None and t >= fork) for rows in (mine, theirs))
        out[c] = (prompt, a, b, x, y)
    return out


def test_preferences(spark, monkeypatch):
    rng = random.Random(7)
    said = [(c, t, ["user", "assistant"][t % 2], prose(rng, 5)) for c in range(60) for t in range(rng.randint(1, 6))]
    said += [(100, None, None, None), (100, 1, "assistant", ""), (101, 0, "user", "x"), (101, 0, "user", "x"), (101, 1, "assistant", "y"), (101, 1, "assistant", "y"), (None, 0, "user", "lost")]
    said += [(102, t, ["user", "assistant"][t % 2], f"long {t}") for t in range(700)] + [(103, 0, "user", "w " * 400_000), (103, 1, "assistant", "z")]
    df = spark.createDataFrame([(*x, "clash", 1) for x in said], "conv_id long, turn long, role string, text string, part string, fork int")
    sides = preference.contrasted(df)
    lots = sorted({c for c, *_ in said if c is not None}, key=lambda c: (hashlib.md5(f"{preference.SEED}/{c}".encode()).hexdigest(), c))
    lasts = {}
    for c, t, r, x in said:
        if c is not None:
            lasts[c] = max(lasts.get(c, (False, -2, "", "")), (r == "assistant", -1 if t is None else t, r or "", x or ""))
    want = brute_pairs(said, {c: lasts[lots[(k + 1) % len(lots)]][3] for k, c in enumerate(lots)})

    def whole(rows):
        got = {}
        for r in sorted(rows, key=lambda r: (r.pair_id, r.part)):
            p, a, b, x, y = got.get(r.pair_id, ("", "", "", [], []))
            x += [(len(a) + s.start, len(a) + s.end) for s in r.chosen_spans]
            y += [(len(b) + s.start, len(b) + s.end) for s in r.rejected_spans]
            got[r.pair_id] = (p + r.prompt, a + r.chosen, b + r.rejected, x, y)
        return got

    rows_ = preference.preferences(sides).collect()
    assert whole(rows_) == want and sum(r.pair_id == 102 for r in rows_) == 3 and len(rows_) == len(want) + 3
    assert sum(p != "" for p, *_ in want.values()) > 0.7 * len(want)
    monkeypatch.setattr(preference, "BLOCK", 2)
    assert whole(preference.preferences(sides).collect()) == want
    apart = sides.where("in_chosen").withColumn("in_rejected", F.lit(False)).unionByName(sides.where("in_rejected").withColumn("in_chosen", F.lit(False)))
    assert whole(preference.preferences(apart).collect()) == want  # two whole conversations a pair give the same
    assert preference.preference_report(df.limit(0)).count() == 0
    only = preference.preferences(preference.contrasted(df.where("conv_id = 5"))).collect()
    assert [(r.chosen, r.rejected) for r in only if r.part == min(x.part for x in only)] == [("", "")]


def test_most_pairs_have_a_prompt(spark):
    got = preference.preference_report(spark.read.parquet("/root/testdata/sf0.01/conversations.parquet")).collect()
    assert len(got) == 100 and sum(r.prompt != "" for r in got) > 80 and sum(r.chosen != r.rejected for r in got) > 95


# ---- 8 ---------------------------------------------------------------------------------------------------------------------


def brute_lines(data, windows=line_dedup.WINDOWS, least=line_dedup.LEAST_WORDS, passages=True):
    seen, occur = {}, []
    for i, text, *_ in sorted((d for d in data if d[1] is not None), key=lambda d: d[0]):
        lines = text.split("\n")
        n, words = len(lines), [x.count(" ") + 1 for x in lines]
        prints = [int(hashlib.md5(x.encode()).hexdigest()[:8], 16) for x in lines]
        found = set()
        for k, w in enumerate(windows):
            bits = [p % 65536 if k == 0 else p >> 16 for p in prints]
            v = [sum(bits[j - b] * 257**b for b in range(w) if j >= b) % 8191 for j in range(n)]
            starts = [j for j in range(n) if j == 0 or (1 < j and v[j - 1] < v[j - 2] and v[j - 1] <= v[j])]
            for s, e in zip(starts, [*starts[1:], n], strict=True):
                found |= {(c, min(line_dedup.MOST_LINES, e - c)) for c in range(s, e, line_dedup.MOST_LINES)}
        found = {(s, k) for s, k in found if k > 1 and sum(words[s : s + k]) >= least}
        if passages:
            for s in range(n):
                found |= set(next(([(s, e - s + 1)] for e in range(s, n) if sum(words[s : e + 1]) > line_dedup.LONG), []))
                found |= set(next(([(b, s - b + 1)] for b in range(s, -1, -1) if sum(words[b : s + 1]) > line_dedup.LONG), []))
        for s, k in found:
            chunk = "\n".join(lines[s : s + k])
            occur.append((chunk, i, s, k))
            seen[chunk] = min(seen.get(chunk, (i, s)), (i, s))
    gone = {}
    for chunk, i, s, k in occur:
        if seen[chunk] != (i, s):
            gone.setdefault(i, set()).update(range(max(s, seen[chunk][1] + k) if seen[chunk][0] == i else s, s + k))
    return {i: text if text is None else "\n".join(x for k, x in enumerate(text.split("\n")) if k not in gone.get(i, ())) for i, text, *_ in data}


def test_line_dedup(spark, odd, monkeypatch):
    rng = random.Random(8)
    passage = "\n".join(prose(rng, 12) for _ in range(8))
    long = prose(rng, 60)
    texts = ["\n".join([prose(rng, 5), *([passage] if k % 2 else []), *[prose(rng, 9) for _ in range(k % 4)], *([long] if k % 3 == 0 else []), "footer"]) for k in range(40)]
    texts += [passage, passage, "", None, "\n\n\n", "\n".join([passage] * 3), "a line that stays", "\n".join(["a b c"] * 200)]
    data = rows(*texts)
    docs = docs_of(spark, data)
    want = brute_lines(data)
    got = line_dedup.dedup_lines(docs)
    assert got.columns == docs.columns and {r.doc_id: r.text for r in got.collect()} == want
    assert all(r.n_chars == (None if r.text is None else len(r.text)) for r in got.collect())
    assert sum(passage in (t or "") for t in want.values()) == 1 and sum(long in (t or "") for t in want.values()) == 1
    plain = brute_lines(data, passages=False)
    assert {r.doc_id: r.text for r in line_dedup.dedup_lines(docs, passages=False).collect()} == plain
    monkeypatch.setattr(line_dedup, "SENT_BYTES", 0)  # the ways beyond the bound, for hot keys and for others, give the same
    monkeypatch.setattr(line_dedup, "HOT", 5)
    assert {r.doc_id: r.text for r in line_dedup.dedup_lines(docs).collect()} == want
    kept = line_dedup.dedup_lines(odd)
    assert kept.columns == odd.columns and kept.count() == odd.count()
    assert line_dedup.dedup_lines(odd.limit(0)).count() == 0


def test_chunks_of_long_texts(spark):
    """Linear in lines: a text of many lines, and a passage of many lines at other places, whose inner chunks meet."""
    rng = random.Random(22)
    block = [prose(rng, 12) for _ in range(300)]
    texts = ["\n".join([prose(rng, 6) for _ in range(k)] + block + [prose(rng, 6) for _ in range(3)]) for k in range(1, 5)] + ["\n".join(f"line {k} of many lines" for k in range(200_000))]
    gone = {r.doc_id: r.gone for r in line_dedup.removed_lines(docs_of(spark, rows(*texts)), passages=False).collect()}
    assert sorted(gone) == [1, 2, 3] and all(len(g) > 0.9 * 300 for g in gone.values())


# ---- 9 ---------------------------------------------------------------------------------------------------------------------


def test_token_counts(spark, odd, monkeypatch):
    path = tokens.default_path()
    t = tokens.encoder(path)[0]
    got = tokens.token_report(odd).collect()
    assert len(got) == odd.count()
    count = {x: len(t.encode(x or "", add_special_tokens=False)) for x in {r.text for r in odd.collect()}}
    assert sorted(r.n_tokens for r in got) == sorted(count[r.text] for r in odd.collect())
    assert sorted(r.n_bytes for r in got) == sorted(len((r.text or "").encode()) for r in odd.collect())
    rng = random.Random(20)
    signs = ["a", "Zb", "é", "ß", "字", "かな", "。", "，", "한", " ", "  ", "\n", "\t", "\r\n", "\u00a0", "\u3000", "\u2028", "\x1c", "\x1f", "\x85", "'", "'s", "'ll", "7", "42", "!", "-", "<|endoftext|>", "<|", "🙂", "\u0301", "\x00", "\ufffd"]
    texts = ["".join(rng.choice(signs) for _ in range(rng.randint(0, 60))) for _ in range(3000)]
    texts += ["<|endoftext|>", "a <|endoftext|> b", "x<|endoftext|>  y", "it's  we'll\n\n x\r\n\ty", " " * 3000 + "y", "x\n" * 3000]
    want = [len(e) for e in t.encode_batch(texts, add_special_tokens=False)]
    for stretch, batch in ((500_000, 400_000), (1, 1), (7, 50)):
        monkeypatch.setattr(tokens, "STRETCH", stretch)
        monkeypatch.setattr(tokens.stretches, "__defaults__", (stretch,))
        monkeypatch.setattr(tokens, "REMEMBERED", 100 * batch)
        assert tokens.lengths(texts, path, batch) == want
    with pytest.raises(ValueError):
        tokens.with_token_counts(odd, out="score")


def test_token_counts_of_whole_tables_and_very_long_texts(spark):
    t = tokens.encoder(tokens.default_path())[0]
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    texts = {r.doc_id: r.text or "" for r in docs.collect()}
    want = dict(zip(texts, map(len, t.encode_batch(list(texts.values()), add_special_tokens=False)), strict=True))
    assert {r.doc_id: r.n_tokens for r in tokens.token_report(docs).collect()} == want
    rng = random.Random(21)
    han = [chr(rng.randrange(0x4E00, 0x9FA6)) for _ in range(500)]
    long = ["".join(rng.choice(han) + ("。" if k % 40 == 39 else "") for k in range(1_700_000)), "\n".join(rng.choice(WORDS) for _ in range(900_000)), " ".join(rng.choice(WORDS) for _ in range(900_000)), "".join(rng.choice(han) for _ in range(200_000))]
    assert all(len(list(tokens.stretches(x))) > 3 and "".join(tokens.stretches(x)) == x for x in long[:3])
    assert len(list(tokens.stretches(long[3], 1000))) == 1  # no safe boundary: whole
    got = tokens.lengths(long, tokens.default_path())
    assert got == [len(t.encode(x, add_special_tokens=False)) for x in long]


def test_both_libraries_agree_on_latin(spark):
    path = tokens.default_path()
    chars = [chr(c) for c in [*range(0x250), *range(0x2010, 0x2020)]]
    texts = ["".join(f"{a}{b}x {a} {b}" for b in chars) for a in chars[::5]]
    texts += [r.text for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").collect()]
    assert tokens.ranks_encoder(path) is not None and sum(not tokens._LATIN.search(x or "") for x in texts) > 500
    assert tokens.lengths(texts, path, ranks=True) == tokens.lengths(texts, path)


def test_groups_of_rows():
    assert list(tokens.groups([], 5)) == [] and list(tokens.groups([3, 3, 9, 0, 0, 5], 6)) == [(0, 2), (2, 1), (3, 3)]
    assert list(tokens.groups([100, 1], 6)) == [(0, 1), (1, 1)]


# ---- 10 --------------------------------------------------------------------------------------------------------------------


def brute_padding(lengths, k):
    x = sorted(set(lengths))
    best = None
    for cuts in itertools.combinations(x[:-1], min(k, len(x)) - 1):
        bounds = [*cuts, x[-1]]
        total = sum(min(b for b in bounds if b >= n) - n for n in lengths)
        best = total if best is None else min(best, total)
    return best


def test_bucket_bounds():
    rng = random.Random(9)
    for _ in range(40):
        lengths = [rng.randint(0, 30) for _ in range(rng.randint(1, 25))]
        k = rng.randint(1, 5)
        x, c = np.unique(lengths, return_counts=True)
        bounds = packing.best_bounds(x, c, k)
        assert len(bounds) <= k and bounds[-1] == max(lengths)
        assert sum(min(b for b in bounds if b >= n) - n for n in lengths) == brute_padding(lengths, k)
    assert packing.best_bounds(np.array([]), np.array([]), 4) == []


def check_places(got, length, budget):
    """Every row once, in a full batch within the budget of tokens; bounds with the least padding."""
    batches = {}
    for r in got:
        assert r.n_tokens == length[r.doc_id] <= r.bound and r.n_padding == r.bound - r.n_tokens
        batches.setdefault((r.bucket, r.batch), []).append(r)
    for v in batches.values():
        assert sorted(r.slot for r in v) == list(range(len(v))) and len({r.bound for r in v}) == 1
        assert len(v) == 1 or len(v) * v[0].bound <= budget
    for bucket in {b for b, _ in batches}:
        numbers = sorted(n for b, n in batches if b == bucket)
        assert numbers == list(range(len(numbers)))
        assert all((len(batches[bucket, n]) + 1) * batches[bucket, n][0].bound > budget for n in numbers[:-1])
    x, c = np.unique([r.n_tokens for r in got], return_counts=True)
    assert sum(r.n_padding for r in got) == least_padding(x, c, packing.N_BUCKETS)


def least_padding(x, c, k):
    """The plain quadratic programme."""
    x, c = x.astype(float), c.astype(float)
    number, mass = np.concatenate([[0], np.cumsum(c)]), np.concatenate([[0], np.cumsum(c * x)])
    best = np.concatenate([[0], x * number[1:] - mass[1:]])
    for _ in range(min(k, len(x)) - 1):
        best = np.array([0.0, *(min(best[i] + x[j - 1] * (number[j] - number[i]) - (mass[j] - mass[i]) for i in range(j)) for j in range(1, len(x) + 1))])
    return best[-1]


def test_packing(spark, odd):
    rng = random.Random(10)
    data = rows(*[prose(rng, int(rng.paretovariate(0.8) * 3)) for _ in range(300)], None, "")
    t = tokens.encoder(tokens.default_path())[0]
    check_places(packing.pack(docs_of(spark, data), budget=900).collect(), {d[0]: len(t.encode(d[1] or "")) for d in data}, 900)
    words = F.coalesce(F.regexp_count("text", F.lit(r"\S+")), F.lit(0))
    check_places(packing.pack(docs_of(spark, data), budget=200, length=words).collect(), {d[0]: len((d[1] or "").split()) for d in data}, 200)
    assert packing.pack(odd).count() == odd.count() and packing.pack(odd.limit(0)).count() == 0


def test_packing_of_documents(spark):
    """The registered query: real tokens, all batches within the budget or of one row."""
    from segsieve.llm import queries

    t = tokens.encoder(tokens.default_path())[0]
    got = queries.op10_packing(spark, "/root/testdata/sf0.001").collect()
    texts = {r.doc_id: r.text or "" for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").collect()}
    assert sorted(texts) == sorted(r.doc_id for r in got)
    check_places(got, {k: len(t.encode(v, add_special_tokens=False)) for k, v in texts.items()}, packing.TOKEN_BUDGET)


def test_rows_without_ids_spread(spark):
    same = spark.createDataFrame([(None, "one text", "en", f"s{i}" if i < 20_000 else "hot", 1) for i in range(30_000)], DOCS).repartition(8)
    got = sharding.shards(same)
    sizes = [r["count"] for r in got.groupBy("shard").count().collect()]
    assert len(sizes) == 24 and max(sizes) - min(sizes) <= 1
    hot = [r["count"] for r in got.where("source = 'hot'").groupBy("shard").count().collect()]
    assert len(hot) == 24 and max(hot) - min(hot) < 60
    lots = {r.lot for r in common.read_back("shard-rows", spark).collect()}
    assert len(lots) == 30_000


def test_written_and_forgotten(spark):
    common.forget(spark)
    df = common.written(spark.range(5).toDF("v"), "five")
    assert sorted(r.v for r in df.collect()) == list(range(5)) and df.count() == 5
    assert common.forget(spark) == 1 and common.forget(spark) == 0


def test_ranked(spark):
    df = spark.range(1000).selectExpr("id % 3 as g", "id as v", "id div 100 as b")
    got = common.ranked(df, ["g"], "b", ["v"]).collect()
    assert all(r["rank"] == r.v // 3 and r.total == (334 if r.g == 0 else 333) for r in got)
