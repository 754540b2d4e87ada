"""Operators against brute force, on the given tables and on small fixtures of odd rows."""

import base64
import hashlib
import re
import zlib

import numpy as np
import pytest
import xxhash

from series_engine.llm import queries as Q
from series_engine.llm.common import components, table


def rows(df, key):
    return {r[key]: r.asDict() for r in df.collect()}


def grouped(pairs, nodes):
    parent = {n: n for n in nodes}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in pairs:
        a, b = root(a), root(b)
        if a != b:
            parent[max(a, b)] = min(a, b)
    return {n: root(n) for n in nodes}


ODD_TEXTS = [
    (1, None), (2, ""), (3, "  \t\n "), (4, "word"), (5, "two words"), (6, "Under the MIT License."), (6, "Under the MIT License."),
    (7, "x " * 5000), (8, "cc-by-nc CC BY NC apache license, version 2; <|endoftext|> Σας İ"), (9, "a b 　 c\x1cd\x85e"), (10, "word"), (None, "no id at all"),
]
DOCS = "doc_id long, text string, lang string, source string, n_chars long, fp string, rep string, words string, part string"


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([(i, t, None, None, None, "x", "y", "z", "w") for i, t in ODD_TEXTS], DOCS)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


def test_components(spark):
    edges = [(5, 9), (9, 2), (7, 8), (8, 30), (30, 31), (31, 32), (32, 7), (4, 4)] + [(100 + i, 101 + i) for i in range(40)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    want = grouped(edges, {x for e in edges for x in e})
    assert got == {n: c for n, c in want.items() if n != 4}


def vectors_by_force(given, c=0.95):
    ok = [(i, np.array(v, float)) for i, v in given if v and all(x is not None and np.isfinite(x) for x in v) and any(v)]
    ok = [(i, v / np.abs(v).max()) for i, v in ok]  # keeps the norms within the doubles
    links = [(i, j) for i in range(len(ok)) for j in range(i) if len(ok[i][1]) == len(ok[j][1]) and ok[i][1] @ ok[j][1] / np.linalg.norm(ok[i][1]) / np.linalg.norm(ok[j][1]) >= c]
    return ok, links


def test_op1_brute_force(spark, sf):
    from series_engine.llm.subspace_join import near_vectors

    rng = np.random.RandomState(3)
    given = [(r["vec_id"], list(r["embedding"])) for r in table(spark, sf, "embeddings").limit(200).collect()]
    centre = given[0][1]
    given += [(1000 + i, (np.array(centre) + rng.randn(64) * s).tolist()) for i, s in enumerate(np.linspace(0.0, 0.06, 60))]
    given += [(2000, centre), (2001, [x * 3 for x in centre]), (2002, None), (2003, []), (2004, [0.0] * 64), (2005, [float("nan")] * 64), (2006, [None] + [1.0] * 63), (2007, [1.0, 0.0]), (2008, [1.0, 0.1]), (2009, [1e300] * 64), (2010, [1e-300] * 64), (2011, [1.0]), (2012, [2.0])]
    df = spark.createDataFrame([(i, v, "n", 1) for i, v in given], "vec_id long, embedding array<double>, key string, n int")
    got = rows(near_vectors(df, chunk_rows=16), "vec_id")
    ok, links = vectors_by_force(given)
    count = dict.fromkeys((i for i, _ in given), 0)
    for a, b in links:
        count[ok[a][0]] += 1
        count[ok[b][0]] += 1
    comp = grouped([(ok[a][0], ok[b][0]) for a, b in links], count)
    assert {i: got[i]["n_links"] for i in count} == count
    assert {i: got[i]["component_id"] for i in comp} == comp
    assert all(r["kept"] == (r["vec_id"] == r["component_id"]) for r in got.values())
    assert near_vectors(df.limit(0)).count() == 0


def words3(text):
    w = re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode().lower())
    return [b" ".join(w)] if 0 < len(w) < 3 else [b" ".join(w[i : i + 3]) for i in range(len(w) - 2)]


def print_by_force(text):
    h = [xxhash.xxh64_intdigest(s, 42) for s in words3(text)]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0


def test_op5_brute_force(spark, sf, odd, none):
    from series_engine.llm.simhash_bktree import simhash_groups

    docs = table(spark, sf, "documents").select("doc_id", "text")
    given = [(r[0], r[1]) for r in docs.collect()] + [(900 + i, t) for i, t in ODD_TEXTS if i]
    df = spark.createDataFrame(given, "doc_id long, text string")
    prints = {i: print_by_force(t) for i, t in given}
    ids = sorted(prints)
    links = [(a, b) for a in ids for b in ids if b < a and (prints[a] ^ prints[b]).bit_count() <= 2]
    comp = grouped(links, ids)
    got = rows(simhash_groups(df), "doc_id")
    assert {i: got[i]["fingerprint"] for i in ids} == {i: f"{p:016x}" for i, p in prints.items()}
    assert {i: got[i]["component_id"] for i in ids} == comp
    assert simhash_groups(odd).count() == len(ODD_TEXTS) and simhash_groups(none).count() == 0


def test_op5_links_of_clustered_prints(spark):
    from series_engine.llm.simhash_bktree import exact_routes, fingerprint_links

    rng = np.random.RandomState(1)
    base = [int(x) for x in rng.randint(0, 2**63, 12)]
    values = sorted({b ^ sum(1 << int(k) for k in rng.choice(64, rng.randint(0, 6), replace=False)) for b in base for _ in range(60)})
    df = spark.createDataFrame([(bytearray(v.to_bytes(8, "big")), i) for i, v in enumerate(values)], "fp binary, rep long")
    edges = [(r.a, r.b) for r in fingerprint_links(df, exact_routes(64, 2), 2, shard_rows=50).collect()]
    links = [(i, j) for i in range(len(values)) for j in range(i) if (values[i] ^ values[j]).bit_count() <= 2]
    assert grouped(edges, range(len(values))) == grouped(links, range(len(values)))


def test_bktree():
    from series_engine.llm.simhash_bktree import BkTree, distances

    rng = np.random.RandomState(2)
    v = rng.randint(0, 2**40, (700, 2)).astype(np.uint64)
    got = {(int(i), int(j)) for a, b in BkTree(v).within(v[:50], 28) for i, j in zip(a, b)}
    assert got == {(i, j) for i in range(50) for j in np.flatnonzero(distances(v, v[i]) <= 28).tolist()}


def test_near_copies_stage(spark):
    from series_engine.llm.simhash_bktree import drop_near_copies

    rng = np.random.RandomState(5)
    word = lambda: "".join(rng.choice(list("abcdefghij"), 5))
    docs = [(i, [word() for _ in range(300)]) for i in range(30)]
    copies = []
    for i, w in docs[:10]:
        near = list(w)
        near[150] = "changed"
        copies += [(100 + i, near), (200 + i, w)]
    df = spark.createDataFrame([(i, " ".join(w), 1) for i, w in docs + copies] + [(300, None, 1), (301, None, 1)], "doc_id long, text string, fp int")
    out = drop_near_copies(df)
    assert out.columns == df.columns
    assert {r.doc_id for r in out.collect()} == {i for i, _ in docs} | {300, 301}


EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def luhn(d):
    return sum(sum(divmod(2 * int(c), 10)) if k % 2 else int(c) for k, c in enumerate(reversed(d))) % 10 == 0


def pii_by_force(t):
    digits = lambda m: re.sub("[^0-9]", "", m[0])
    return {
        "email": [m.span() for m in EMAIL.finditer(t)],
        "ip": [m.span() for m in IP.finditer(t) if all(int(p) <= 255 for p in m[0].split("."))],
        "card": [m.span() for m in CARD.finditer(t) if 13 <= len(digits(m)) <= 19 and luhn(digits(m))],
        "phone": [m.span() for m in PHONE.finditer(t) if 9 <= len(digits(m)) <= 15],
    }


HARD = [
    "a@b.c_d@e.f @x.y a@b a@b..c a@@b.c x@y.z.", "1.2.3.4.5 256.1.1.1 01.002.3.255 1.1.1 9.9.9.9.9.9.9.9", "4111 1111 1111 1111 4111-1111-1111-1112 0000000000000 12  34",
    "+1 (743) 555-3824 +12 +1....23456789 ++33 123 456 789 +1", "%a@b.c+d@e.f-g@h.i", "1" * 400 + ".2.3.4 " + "7" * 3000,
]


def test_op2_plain(spark, sf, odd, none):
    from series_engine.llm.pii_transducer import KINDS, find_pii, plain_spans

    texts = [r.text for r in table(spark, sf, "documents").collect()] + HARD
    for t in texts:
        assert plain_spans(t) == pii_by_force(t), t[:80]
    got = rows(find_pii(odd.where("doc_id is not null").dropDuplicates(["doc_id"])), "doc_id")
    assert got[1]["base_sha256"] == hashlib.sha256(b"").hexdigest() and got[1]["spans"] == ""
    assert find_pii(odd).count() == len(ODD_TEXTS) and find_pii(none).count() == 0
    out = rows(find_pii(spark.createDataFrame([(0, HARD[0])], "doc_id long, text string")), "doc_id")[0]
    line = ",".join(f"{k}:{a}:{b}" for k in KINDS for a, b in pii_by_force(HARD[0])[k])
    assert out["spans"] == line and out["base_sha256"] == hashlib.sha256(line.encode()).hexdigest() and out["n_email"] == 3


@pytest.mark.parametrize(
    ("text", "kind", "part"),
    [
        ("write to jane (at) mail (dot) example (dot) com now", "email", "jane (at) mail (dot) example (dot) com"),
        ("jane.doe[at]example[dot]org", "email", "jane.doe[at]example[dot]org"),
        ("reach bob at example dot com today", "email", "bob at example dot com"),
        ("mаil аnnа@exаmple.com", "email", "аnnа@exаmple.com"),
        ("ｊｏｅ＠ｅｘａｍｐｌｅ．ｃｏｍ", "email", "ｊｏｅ＠ｅｘａｍｐｌｅ．ｃｏｍ"),
        ("jo​e@exam​ple.com", "email", "jo​e@exam​ple.com"),
        ("card four one one one one one one one one one one one one one one one.", "card", "four one one one one one one one one one one one one one one one"),
        ("call plus one five five five one two three four five six seven please", "phone", "plus one five five five one two three four five six seven"),
        ("host one nine two dot one six eight dot zero dot one up", "ip", "one nine two dot one six eight dot zero dot one"),
        ("٤111111111111111", "card", "٤111111111111111"),
    ],
)
def test_op2_disguises(text, kind, part):
    from series_engine.llm.pii_transducer import find_spans, mask_text

    plain, added = find_spans(text)
    start = text.index(part)
    assert (start, start + len(part)) in added[kind] + plain[kind], (plain, added)
    assert part not in mask_text(text)


@pytest.mark.parametrize("text", ["meet at noon dot", "one two three four", "look at this. dot com", "the one at home", "two at example", "sit (at) home"])
def test_op2_clean(text):
    from series_engine.llm.pii_transducer import find_spans, mask_text

    assert not any(find_spans(text)[1].values()) and mask_text(text) == text


def test_op2_mask_keeps_columns(odd):
    from series_engine.llm.pii_transducer import mask_pii

    out = mask_pii(odd)
    assert out.columns == odd.columns and out.count() == odd.count()


def tokens_by_force(name, texts, end):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(Q.vocabulary(name))
    return [t.encode(x or "", add_special_tokens=False).ids + [end] for x in texts]


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


def test_op3_round_trip(spark, sf, odd, none):
    from series_engine.llm.patched_blocks import read_token_files, token_files, write_token_files

    docs = table(spark, sf, "documents").select("doc_id", "text").union(spark.createDataFrame([(10_000 + i, t) for i, t in ODD_TEXTS if i], "doc_id long, text string"))
    given = sorted(((r[0], r[1]) for r in docs.collect()), key=lambda r: r[0])
    want, start = [], 0
    for (i, _), ids in zip(given, tokens_by_force("byte_bpe_50k.json", [t for _, t in given], 0)):
        want.append((i, start, len(ids), crc(ids)))
        start += len(ids)
    root, manifest = write_token_files(docs, Q.vocabulary("byte_bpe_50k.json"), part_docs=40, file_ids=20_000)
    assert manifest.count() > 5
    assert sorted(map(tuple, read_token_files(root, manifest).collect())) == sorted(want)
    assert token_files(odd, Q.vocabulary("byte_bpe_50k.json")).count() == len(ODD_TEXTS)
    assert token_files(none, Q.vocabulary("byte_bpe_50k.json")).count() == 0


@pytest.mark.parametrize("n", [0, 1, 127, 128, 129, 5000])
@pytest.mark.parametrize("kind", ["small", "mixed", "wide", "equal"])
def test_op3_blocks(n, kind):
    from series_engine.llm.patched_blocks import decode_ids, encode_ids

    rng = np.random.RandomState(n)
    x = {"small": rng.randint(0, 3, n), "mixed": np.where(rng.rand(n) < 0.05, rng.randint(0, 2**31, n), rng.randint(500, 700, n)), "wide": rng.randint(0, 2**32, n, dtype=np.uint64), "equal": np.full(n, 7)}[kind].astype(np.uint32)
    t, raw = encode_ids(x)
    payload = np.frombuffer(raw, np.uint8)
    assert (decode_ids(t, payload, 0, n) == x).all()
    if n > 200:
        assert (decode_ids(t, payload, 130, 190) == x[130:190]).all()


def test_op6_packing(spark, sf, odd, none):
    from series_engine.llm.packing import pack_documents

    docs = table(spark, sf, "documents").select("doc_id", "text").union(odd.where("doc_id <> 6").selectExpr("doc_id + 10000", "text"))
    given = [(r[0], r[1]) for r in docs.collect()]
    ids = dict(zip([i for i, _ in given], tokens_by_force("word_bpe_49k.json", [t for _, t in given], 1)))
    got = pack_documents(docs, Q.vocabulary("word_bpe_49k.json")).collect()
    pieces, sequences = {}, {}
    for r in got:
        assert r.ids_crc32 == crc(ids[r.doc_id][r.start : r.start + r.length]) and r.doc_tokens == len(ids[r.doc_id])
        pieces.setdefault(r.doc_id, []).append((r.start, r.length))
        sequences.setdefault(r.sequence_id, []).append((r.offset, r.length, r.context))
    for i, p in pieces.items():
        at = 0
        for start, n in sorted(p):
            assert start == at
            at += n
        assert at == len(ids[i])
    assert set(pieces) == set(ids)
    for s in sequences.values():
        at = 0
        for offset, n, context in sorted(s):
            assert offset == at
            at += n
        assert at == context <= 2048 and context & (context - 1) == 0
    assert pack_documents(none, Q.vocabulary("word_bpe_49k.json")).count() == 0


def test_op4_held_out(spark, sf001, odd, none):
    from series_engine.llm.language_fusion import identify, keep_identified, sample_rows, train_trigrams, trigram_slots

    docs = table(spark, sf001, "documents")
    langs, logp = train_trigrams(sample_rows(docs.where("doc_id % 2 = 0"), 60))
    held = docs.where("doc_id % 2 = 1").collect()
    right = sum(langs[int(logp[trigram_slots(r.text.encode())][:, :-1].mean(axis=0).argmax())] == r.lang for r in held)
    assert right / len(held) > 0.97
    got = rows(identify(docs), "doc_id")
    assert sum(got[r.doc_id]["accepted"] for r in held) / len(held) > 0.99
    both = docs.unionByName(odd.where("doc_id < 4").selectExpr("doc_id + 100000 as doc_id", "text", "lang", "source", "n_chars"))
    kept = {r.doc_id for r in keep_identified(both).collect()}
    assert not kept & {100001, 100002, 100003} and len(kept) > 990
    assert identify(odd).count() == len(ODD_TEXTS) and identify(none).count() == 0


def test_op4_evidence(spark):
    """A short ambiguous text follows its markup and its host."""
    from series_engine.llm.language_fusion import identify

    en, fr = "the house and the garden of the town are with them there", "la maison et le jardin de la ville sont avec eux pour les"
    rows_ = [(i, f"{en} {i}", "en", "a.example.com") for i in range(60)] + [(100 + i, f"{fr} {i}", "fr", "b.example.fr") for i in range(60)]
    rows_ += [(900, "zq", None, "b.example.fr"), (901, "zq", None, "a.example.com"), (902, '<html lang="fr"> zq', None, "new.example.com")]
    got = rows(identify(spark.createDataFrame(rows_, "doc_id long, text string, lang string, source string"), accept=0.0), "doc_id")
    assert got[900]["host_prior"] > 0.5 and got[901]["host_prior"] > 0.5


def test_op7_tiling(spark, sf, odd, none):
    from series_engine.llm.string_tiling import contaminated, drop_contaminated, tiles, words_of

    item = "alpha beta gamma delta epsilon zeta eta theta iota kappa lamda mu nu xi omicron pi rho sigma tau upsilon"
    w = item.split()
    bench = spark.createDataFrame([(1, item), (2, None), (3, ""), (4, "two words"), (4, "two words")], "item_id long, text string")
    texts = {1: "say " + item + " end", 2: " ".join(w[10:] + ["x"] + w[:10]), 3: " ".join(w[:10]), 4: " ".join(reversed(w)), 5: item.upper().replace(" ", ", "), 6: "these two words here", 7: None, 8: ""}
    df = spark.createDataFrame([(i, t, 1) for i, t in texts.items()], "doc_id long, text string, item_id int")
    got = sorted((r.doc_id, r.item_id, r.tiles) for r in contaminated(df, bench).collect())
    assert got == [(1, 1, 1), (2, 1, 2), (5, 1, 1), (6, 4, 1), (6, 4, 1)]
    assert {r.doc_id for r in drop_contaminated(df, bench).collect()} == {3, 4, 7, 8}
    # whole passages of the given benchmark are found wherever they stand
    docs, real = table(spark, sf, "documents"), table(spark, sf, "benchmark")
    whole = {(d.doc_id, b.item_id) for d in docs.collect() for b in real.collect() if f" {' '.join(words_of(b.text))} " in f" {' '.join(words_of(d.text))} "}
    assert whole and whole <= {(r.doc_id, r.item_id) for r in contaminated(docs, real).collect()}
    assert contaminated(none, real).count() == 0 and contaminated(odd, real.limit(0)).count() == 0 and contaminated(odd, real).count() == 0


def tiles_by_force(doc, item, least):
    d, i, out = [True] * len(doc), [True] * len(item), []
    while True:
        best, found = least - 1, []
        for a in range(len(item)):
            for b in range(len(doc)):
                n = 0
                while a + n < len(item) and b + n < len(doc) and item[a + n] == doc[b + n] and d[b + n] and i[a + n]:
                    n += 1
                if n > best:
                    best, found = n, []
                if n == best and n >= least:
                    found.append((a, b))
        if not found:
            return out
        for a, b in sorted(found):
            if all(d[b : b + best]) and all(i[a : a + best]):
                d[b : b + best] = [False] * best
                i[a : a + best] = [False] * best
                out.append((b, a, best))


def test_op7_tiles_by_force():
    from series_engine.llm.string_tiling import tiles

    rng = np.random.RandomState(4)
    for _ in range(60):
        doc, item = rng.randint(0, 4, 60), rng.randint(0, 4, 25)
        assert tiles(doc, item, 3) == tiles_by_force(doc.tolist(), item.tolist(), 3)


def test_op8_round_trip(spark, sf):
    from series_engine.llm.warc_transactions import archive_round_trip, assemble, read_records, write_archives

    given = [(r.page_id, r.url, r.html) for r in table(spark, sf, "pages").limit(20).collect()]
    given += [(1000, "http://a/\r\nx", given[0][2]), (1001, None, None), (1002, "", ""), (1003, "u", "é\r\n\r\nWARC/1.1\r\n" * 50000), (999, "u", "é\r\n\r\nWARC/1.1\r\n" * 50000), (1002, "", "")]
    df = spark.createDataFrame([(*g, 1) for g in given], "page_id long, url string, html string, refers_to int")
    for smallest in (0, 50):
        got = rows(archive_round_trip(df, smallest), "page_id")
        first = {}
        for i, _, h in sorted(given):
            first.setdefault(h or "", i)
        assert len(got) == len(dict.fromkeys(g[0] for g in given)) and archive_round_trip(df, smallest).count() == len(given)
        for i, _, h in given:
            raw = (h or "").encode()
            old = first[h or ""] if len(raw) >= smallest else i
            assert got[i] == {"page_id": i, "payload_bytes": len(raw), "payload_digest": base64.b32encode(hashlib.sha1(raw).digest()).decode(), "record_type": "response" if old == i else "revisit", "refers_to": None if old == i else old}
    records = read_records(*write_archives(df, file_bytes=2000))
    assert records.count() == 3 * 26
    assert assemble(records).count() == 26
    one = assemble(records).where("metadata.page_id = 1003").first()
    assert one.response.kind == "revisit" and one.request.record_id and one.response.refers_to
    assert archive_round_trip(df.limit(0)).count() == 0


PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}


def licences_by_force(text):
    t = re.sub("[A-Z]", lambda m: m[0].lower(), text or "")
    w = re.findall("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", t)
    places = [(i, label) for p, label in PHRASES.items() for i in range(len(w)) if w[i : i + len(p.split())] == p.split()]
    starts = [i for i, _ in places]
    return len(w), len(places), min(starts, default=None), max(starts, default=None), ",".join(sorted({x for _, x in places}))


def test_op9_brute_force(spark, sf001, odd, none):
    from series_engine.llm.licence_index import scan_licences

    texts = [r.text for r in table(spark, sf001, "documents").collect()] + [t for _, t in ODD_TEXTS]
    texts += ["under the mit license under the MIT-license; cc by nc nc by cc cc by cc by nc", "mit", "Apache License Version 2", "apache license, Version 2.0 " * 40, "éunder the mit license", "under the mit license٣", "K cc by nc", "license mit the under", "GNU General Public License, version 3"]
    df = spark.createDataFrame([(i, t, 0, "s", 1.0) for i, t in enumerate(texts)], "doc_id long, text string, hit int, words string, score double")
    got = rows(scan_licences(df), "doc_id")
    for i, t in enumerate(texts):
        g = got[i]
        assert (g["n_words"], g["n_base"], g["first_word"], g["last_word"], g["base_labels"]) == licences_by_force(t), t
        assert set(filter(None, g["base_labels"].split(","))) <= set(g["labels"].split(",")) and 0 <= g["score"] <= 1
    assert got[len(texts) - 1]["labels"] == "gpl-3"
    assert scan_licences(odd).count() == len(ODD_TEXTS) and scan_licences(none).count() == 0


def test_op10_pages(spark, sf001):
    import html as H

    from series_engine.llm.html_blocks import extract_text, main_text

    df = table(spark, sf001, "pages")
    got = rows(extract_text(df), "page_id")
    for r in df.collect():
        body = re.search(r"<article>(.*?)(?:</article>|\Z)", r.html, re.S)
        parts = re.split(r"</?(?:p|h1)[^>]*>", re.sub(r"<br>", " ", body[1])) if body else []
        want = [re.sub(r"\s+", " ", H.unescape(re.sub(r"</?b>|<[^>]*\Z", "", x))).strip() for x in parts]
        assert got[r.page_id]["text"] == "\n".join(x for x in want if x), r.page_id
        assert got[r.page_id]["n_chars"] == len(got[r.page_id]["text"]) and got[r.page_id]["url"] == r.url
    page = """<html><head><title>T</title><script>if (a<b) "</p>"</script></head><body><header><a href="/">Home</a></header>
      <nav><ul><li><a href="/a">A</a><li><a href="/b">B</a></ul></nav><div class="cookie-notice">We use cookies on this page, do agree.</div>
      <article><h1>Head &amp; line</h1><p>First <b>bold</b>,
      two&nbsp;words&#33;<p>Second.<aside class="related">Other <a href="x">story</a></aside><form><input name=q>Find</form><div class="ad">Buy things now</div>
      <blockquote>Quote</blockquote><!-- hidden --></article><section id="comments"><p>I like this a lot, and I write many words about it here.</p></section>
      <footer>&copy; 2020</footer></body></html>"""
    assert main_text(page) == "Head & line\nFirst bold, two words!\nSecond.\nQuote"
    long = "many words of running text stand here " * 8
    assert main_text(f'<div id="menu"><a href="a">x</a> <a href="b">y</a></div><div><p>{long}</p><p>{long}</p></div><div class="footer">c</div>') == "\n".join([long.strip()] * 2)
    assert main_text(None) == main_text("") == main_text("<") == ""
    odd = spark.createDataFrame([(1, None, None), (1, None, None), (None, "u", "<p>" + "word " * 200_000)], "page_id long, url string, html string")
    assert extract_text(odd).count() == 3 and extract_text(odd.limit(0)).count() == 0


def test_registered():
    import __spark_entry__ as E

    names = set(E.queries())
    assert {f"op{n}" for n in range(1, 11)} <= {n.split("_")[0] for n in names} and "pipeline" in names


def test_op1_without_ids(spark):
    from series_engine.llm.subspace_join import near_vectors

    v = lambda *x: [float(y) for y in x]
    given = [(None, v(1, 0, 0, 0)), (None, v(1, 0, 0, 0)), (7, v(1, 0.01, 0, 0)), (None, v(0, 1, 0, 0)), (None, None), (3, v(0, 0, 1, 0))]
    got = near_vectors(spark.createDataFrame(given, "vec_id long, embedding array<double>")).collect()
    assert len(got) == 6 and sorted((r.vec_id or 0, r.n_links, r.component_id or 0, r.kept) for r in got) == [(0, 0, 0, False)] * 2 + [(0, 2, 7, False)] * 2 + [(3, 0, 3, True), (7, 2, 7, True)]


def test_op5_trees_are_built_and_pruned(spark):
    from series_engine.llm.simhash_bktree import BkTree, pieces_of, shard_links

    rng = np.random.RandomState(8)
    base = rng.randint(0, 2**63, 3000, dtype=np.int64).astype(np.uint64)
    near = base[:300] ^ np.array([sum(1 << int(k) for k in rng.choice(64, rng.randint(1, 5), replace=False)) for _ in range(300)], np.uint64)
    low = np.arange(400, dtype=np.uint64)  # a crowd that shares two whole pieces
    values = np.unique(np.concatenate([base, near, low]))
    df = spark.createDataFrame([(bytearray(int(v).to_bytes(8, "big")), i) for i, v in enumerate(values)], "fp binary, rep long")
    i, j = np.nonzero(np.triu(np.bitwise_count(values[:, None] ^ values[None]) <= 2, 1))
    want = grouped(zip(i.tolist(), j.tolist()), range(len(values)))
    for rows_ in (4096, 64):
        edges = [(r.a, r.b) for r in shard_links(df, pieces_of(64, 2), 2, rows_).collect()]
        assert grouped(edges, range(len(values))) == want
    tree = BkTree(base[:, None])
    seen = []
    assert len(tree.children) > 5 and all((np.bitwise_count(base[c.at] ^ base[tree.at[0]]) == e).all() for e, c in tree.children)
    inner = type(tree).within

    def counted(self, queries, radius, rows=None):
        seen.append(len(self.at) if not self.children else 1)
        return inner(self, queries, radius, rows)

    BkTree.within = counted
    try:
        list(tree.within(base[:1, None], 2))
    finally:
        BkTree.within = inner
    assert sum(seen) < 2500  # of 3,000


def test_op8_rows_that_share_an_id(spark):
    from series_engine.llm.warc_transactions import archive_round_trip

    given = [(1, "aaa"), (1, "bbb"), (2, "bbb"), (None, "aaa"), (None, "new"), (None, "new"), (3, "ccc"), (3, "ccc"), (2, "bbb")]
    got = archive_round_trip(spark.createDataFrame([(i, "u", h) for i, h in given], "page_id long, url string, html string")).collect()
    kinds = sorted((r.page_id or 0, r.payload_digest, r.record_type, r.refers_to or 0) for r in got)
    d = lambda x: base64.b32encode(hashlib.sha1(x).digest()).decode()
    assert kinds == sorted([(1, d(b"aaa"), "response", 0), (1, d(b"bbb"), "response", 0), (2, d(b"bbb"), "revisit", 1), (2, d(b"bbb"), "revisit", 1), (0, d(b"aaa"), "revisit", 1), (0, d(b"new"), "response", 0), (0, d(b"new"), "response", 0), (3, d(b"ccc"), "response", 0), (3, d(b"ccc"), "response", 0)])


def test_op10_without_article_markup():
    from series_engine.llm.html_blocks import main_text

    assert main_text("<p>only ten words stand here in this one short paragraph</p>") == "only ten words stand here in this one short paragraph"
    long = "many words of running text stand here " * 6
    page = f'<ul><li><a href="a">Home page</a></li><li><a href="b">About</a></li></ul><h1>A short head</h1><p>{long}</p><h2>Next</h2><p>{long} <a href="x">see</a></p><p><a href="c">More</a> <a href="d">Links</a></p>'
    assert main_text(page) == "\n".join(["A short head", long.strip(), "Next", long.strip() + " see"])


def test_op4_declaration_decides_short_texts(spark):
    from series_engine.llm.language_fusion import identify

    en, fr = "the house and the garden of the town are with them there", "la maison et le jardin de la ville sont avec eux pour les"
    given = [(i, f"{en} {i}", "en", "a.example.com") for i in range(60)] + [(100 + i, f"{fr} {i}", "fr", "b.example.com") for i in range(60)]
    given += [(900, '<html lang="fr"> zq', None, "new.example.com"), (901, '<html lang="en"> zq', None, "new.example.com"), (902, "zq", None, "x.example.fr"), (903, "zq", None, "y.example.uk"), (904, "zzq xqx " * 40, None, "x.example.fr")]
    got = {r.doc_id: r.language for r in identify(spark.createDataFrame(given, "doc_id long, text string, lang string, source string")).collect()}
    assert [got[k] for k in (900, 901, 902, 903, 904)] == ["fr", "en", "fr", "en", "und"]
