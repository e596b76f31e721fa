"""Values of odd rows and of the registered queries, against brute force."""

import hashlib
import random
import re
import time
import zlib
from collections import Counter, defaultdict

import corpus_pipeline
import numpy as np
import pytest
from pyspark.sql import functions as F

from pathgrid.llm import flac, langid, licenses, merkle, mixing, neardup, packing, pii, queries, secrets, toxicity


def test_a_word_of_many_pieces_keeps_all_ids():
    r = random.Random(3)
    word = "".join(r.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(200_000))
    w = packing.WordPieces(packing.default_vocabulary())
    got, other = w.encode([f"{word} end", "x"])
    assert got.tolist() == w.whole(f"{word} end").tolist() and len(got) > 65_536
    assert other.tolist() == w.whole("x").tolist()


def test_registered_packing_digests(spark, sf):
    w = packing.WordPieces(packing.default_vocabulary())
    rows = queries.op1_packing(spark, sf).collect()
    texts = {x["doc_id"]: x["text"] or "" for x in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    at = dict.fromkeys(texts, 0)
    ids = {d: np.append(w.whole(t), 1).astype("<u4") for d, t in texts.items()}
    for x in sorted(rows, key=lambda x: (x["doc_id"], x["start"])):
        own = ids[x["doc_id"]]
        assert x["start"] == at[x["doc_id"]] and x["doc_tokens"] == len(own)
        assert x["ids_crc32"] == zlib.crc32(own[x["start"] : x["start"] + x["length"]].tobytes())
        at[x["doc_id"]] += x["length"]
    assert at == {d: len(v) for d, v in ids.items()}
    assert len({x["doc_number"] for x in rows}) == len(texts)


RUNS = {
    "dotted": "1." * 100_000 + "1",
    "dotted mail": "a@" + "b." * 100_000 + "c",
    "letters": "x" * 1_000_000,
    "digits": "7" * 1_000_000,
    "mail characters": "a.%+-" * 200_000,
    "at signs": "a@" * 300_000,
    "digit and space": "1 " * 300_000,
    "slashes": "12/" * 200_000,
}


def test_pseudonyms_of_long_runs_take_linear_time(spark):
    df = spark.createDataFrame([(i, f"{t} joe.x@mail.example.com") for i, t in enumerate(RUNS.values())], "doc_id long, text string")
    begin = time.time()
    got = {r["doc_id"]: r["text"] for r in pii.pseudonymise(df).collect()}
    assert time.time() - begin < 60
    for i, (name, t) in enumerate(RUNS.items()):
        assert "joe.x@" not in got[i], name
        if name not in ("dotted mail",):
            assert got[i].startswith(t[:50]), name


def test_pseudonyms_of_odd_forms(spark):
    texts = ["joe@-host.com", "12/31/2020 and 31/12/2020", "5500-0000-0000-0004", "3782 822463 10005", "x4111111111111111", "+1 (017) 555-7713joe@x.com", None, "", "4111111111111111 4111111111111111"]
    df = spark.createDataFrame([(i, t, "k") for i, t in enumerate(texts)], "doc_id long, text string, `__key` string")
    got = {r["doc_id"]: r["text"] for r in pii.pseudonymise(df).collect()}
    assert "joe@" not in got[0] and got[0].endswith("@-host.com")
    first, second = got[1].split(" and ")
    assert first != "12/31/2020" and time.strptime(first, "%m/%d/%Y") == time.strptime(second, "%d/%m/%Y")
    assert got[2] != texts[2] and re.fullmatch(r"5\d{3}-\d{4}-\d{4}-\d{4}", got[2]) and got[3] != texts[3]
    assert got[4] == texts[4] and "joe@" not in got[5] and "555-7713" not in got[5]
    assert got[6] is None and got[7] == "" and len(set(got[8].split())) == 1


def plain_kneser_ney(words, order=toxicity.ORDER, d=toxicity.DISCOUNT):
    """Log-likelihood ratio of a word by definition: words maps each word to (toxic, ordinary) counts."""
    counts, runs = [defaultdict(Counter), defaultdict(Counter)], set()
    for word, n in words.items():
        w = f"\x02{word}\x03"
        for i in range(1, len(w)):
            g = w[max(0, i - order + 1) : i + 1]
            runs.add(g)
            for c in (0, 1):
                if n[c]:
                    counts[c][g[:-1]][g[-1]] += n[c]
    runs = {g[-m:] for g in runs for m in range(2, len(g) + 1)}
    cont = Counter(g[1:] for g in runs)
    after = defaultdict(dict)
    for r, n in cont.items():
        after[r[:-1]][r[-1]] = n

    def shared(context, c):
        if not context:
            k = len(after[""])
            return (max(after[""][c] - d, 0) + d * k / (k + 1)) / sum(after[""].values())
        here = after[context]
        return (max(here.get(c, 0) - d, 0) + d * len(here) * shared(context[1:], c)) / sum(here.values())

    def ratio(word):
        w, total = f"\x02{word}\x03", 0.0
        for i in range(1, len(w)):
            context, c = w[max(0, i - order + 1) : i], w[i]
            if not any(context in x for x in counts):
                continue
            seen = any(c in x[context] for x in counts if context in x)
            logs = []
            for x in counts:
                own = x.get(context, {})
                n = sum(own.values())
                left = d * len(own) / n if n else 1.0
                p = shared(context[1:], c) if seen else 1.0  # a letter seen in neither class: its p cancels
                logs.append(np.log((max(own.get(c, 0) - d, 0) / n if n else 0.0) + left * p))
            total += logs[0] - logs[1]
        return float(np.clip(total, -toxicity.MOST_PER_WORD, toxicity.MOST_PER_WORD))

    return ratio


def test_kneser_ney_ratios_by_definition_and_both_ways_to_score(spark):
    r = random.Random(1)
    syllables = ["ab", "ra", "xo", "mur", "z", "qu"]
    texts = [(i, " ".join("".join(r.choice(syllables) for _ in range(r.randint(1, 5))) for _ in range(30)) + (" vilexo vilera" if i % 3 == 0 else ""), int(i % 3 == 0)) for i in range(60)]
    texts.append((99, "q" * 700 + " ab", 1))
    df = spark.createDataFrame(texts, "doc_id long, text string, toxic int")
    words = defaultdict(lambda: [0, 0])
    for _, t, toxic in texts:
        for w in t.split():
            words[w][1 - toxic] += 1
    ratio = plain_kneser_ney({w: tuple(n) for w, n in words.items()})
    table = toxicity.ratio_rows(toxicity.gram_table_of(toxicity.word_table_of(df.select("text", "toxic")))).toArrow()
    keys, value = table.column("h").to_numpy().view(np.uint64), table.column("ratio").to_numpy()
    order = np.argsort(keys)
    model = toxicity.Model(keys[order], value[order], np.array([1.0, 0.5, -1.0]))
    for w in [*list(words)[:40], "vilemur", "xoxoxo", "neverseen", "q" * 300]:
        points = np.frombuffer(w.encode("utf-32-le"), np.uint32)
        got = model.word_ratios(points, np.array([0]), np.array([len(points)]))[0]
        assert abs(got - ratio(w)) < 1e-3, w
    odd = spark.createDataFrame([(1, None), (2, ""), (3, "  !"), (4, texts[0][1]), (4, texts[0][1]), (None, "neverseen vilera " + "z" * 600), (6, texts[1][1] * 40)], "doc_id long, text string")
    one = toxicity.score(odd, model).collect()
    other = toxicity.score(odd, toxicity.Model(keys[:0], value[:0], model.weights, spark.createDataFrame(list(zip(keys.view(np.int64).tolist(), map(float, value), strict=True)), "h long, ratio float"))).collect()
    key = lambda x: (x["doc_id"] is None, x["doc_id"], x["__score"])
    for a, b in zip(sorted(one, key=key), sorted(other, key=key), strict=True):
        assert a["doc_id"] == b["doc_id"] and abs(a["__score"] - b["__score"]) < 1e-6
    scores = {x["doc_id"]: x["__score"] for x in one}
    assert scores[1] == scores[2] == scores[3]


def test_registered_toxicity_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.01"
    got = {x["doc_id"]: x for x in queries.op10_toxicity(spark, sf).collect()}
    labels = {x["doc_id"]: x["toxic"] for x in spark.read.parquet(f"{sf}/labels.parquet").collect() if x["toxic"] is not None}
    assert len(got) == spark.read.parquet(f"{sf}/documents.parquet").count()
    held = [d for d in got if zlib.crc32(str(d).encode()) % 3 == 1]
    assert all(got[d]["held_out"] == (d in set(held)) and 0 <= got[d]["score"] <= 1 and got[d]["predicted"] == int(got[d]["score"] >= 0.7) for d in got)
    known = [d for d in held if d in labels]
    assert sum(got[d]["predicted"] == labels[d] for d in known) >= 0.97 * len(known)


PLAIN = {0: re.compile(r"""(?ai:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""), 1: re.compile("AKIA[A-Z0-9]+"), 2: re.compile("[0-9a-f]+")}


def test_registered_secrets_by_the_plain_patterns(spark, sf):
    texts = {x["doc_id"]: x["text"] or "" for x in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    for x in queries.op2_secrets(spark, sf).collect():
        t = texts[x["doc_id"]]
        base = [(m.start(), 0, m.end()) for m in PLAIN[0].finditer(t) if len(m[1]) >= 12]
        base += [(m.start(), 1, m.end()) for m in PLAIN[1].finditer(t) if len(m[0]) >= 18]
        base += [(m.start(), 2, m.end()) for m in PLAIN[2].finditer(t) if len(m[0]) >= 16]
        assert [x["n_assign"], x["n_access"], x["n_hex"]] == [sum(k == i for _, k, _ in base) for i in range(3)]
        assert x["base_sha256"] == secrets.base_digest(sorted(base))
        got = x["spans"].split(",") if x["spans"] else []
        assert set(got) >= {f"{secrets.KINDS[k]}:{s}:{e}" for s, k, e in base} and len(got) - len(base) == x["n_format"]


def test_a_kind_held_out_is_found_by_the_format_of_the_others(spark):
    """Keys that stand bare in some documents and in an assignment in others; and credentials of letters only."""
    r = random.Random(9)
    key = lambda: "".join(r.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789") for _ in range(32))
    letters = lambda: "".join(r.choice("QWXZKJVBqwxzkjvb") for _ in range(14))
    compound = lambda: "".join(r.choice(["stream", "over", "water", "light", "house", "under", "ing", "mont"]) for _ in range(4))
    rows, bare = [], {}
    for i in range(400):
        words = [compound() if r.random() < 0.3 else r.choice(["the", "of", "see", "to"]) for _ in range(40)]
        made = key() if i % 2 else letters()
        if i < 200:
            words[20] = f"token={made}"
        elif i < 230:
            words[20] = bare[i] = made
        rows.append((i, " ".join(words)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    g = secrets.learn(df)
    assert g.recall["assign"] > 0.8 and g.false_rate <= 0.02
    hits = wrong = 0
    for x in secrets.scan(df, g).collect():
        text = rows[x["doc_id"]][1]
        for s in x["spans"]:
            assert s["score"] is not None
            if s["kind"] == "format":
                found = text[s["start"] : s["stop"]]
                hits, wrong = hits + (found == bare.get(x["doc_id"])), wrong + (found != bare.get(x["doc_id"]))
    assert hits >= 24 and wrong <= 40
    long = "k9" * 100_000
    got = secrets.scan(spark.createDataFrame([(1, f"token={long} x"), (2, None), (2, ""), (None, "secret: ...........")], "doc_id long, text string"), g).collect()
    spans = {x["doc_id"]: [(s["kind"], s["start"], s["stop"]) for s in x["spans"]] for x in got}
    assert spans == {1: [("assign", 0, 6 + len(long))], 2: [], None: []}


def test_one_of_each_class_keeps_all_columns(spark):
    rows = [(2, "one two three four five six", "a"), (1, "one two three four five six", "b"), (None, "", "c"), (None, None, "d"), (5, "another text", "e"), (5, "another text", "e")]
    df = spark.createDataFrame(rows, "doc_id long, text string, `__key` string")
    got = sorted((tuple(r) for r in neardup.keep_one_of_each_class(df).collect()), key=str)
    assert [r for r in got if r[0] is not None] == [(1, rows[0][1], "b"), (5, "another text", "e")]
    assert len(got) == 3 and got[-1][2] in ("c", "d")
    classes = sorted((r["doc_id"] or 0, r["class_id"] or 0, r["stays"]) for r in neardup.near_duplicate_classes(df).collect())
    assert [c[:2] for c in classes] == [(0, 0), (0, 0), (1, 1), (2, 1), (5, 5), (5, 5)] and (2, 1, False) in classes


def check_edits(rows, got):
    """Rows (doc_id, text) against the rows of fingerprint_edits; ties and null ids in the order of their texts."""
    line = sorted(((d, t or "") for d, t in rows), key=lambda r: (r[0] is None, -(r[0] or 0), r[1]))
    want = []
    for (d, t), (_, after) in zip(line, line[1:] + line[:1], strict=True):
        new = merkle.edited(t, after)
        old_print, new_print, next_print = merkle.fingerprints([t, new, after])
        assert 0 <= merkle.likeness(old_print, new_print) <= 1
        want.append((d, len(t), hashlib.sha256(new.encode()).hexdigest(), old_print, new_print, round(merkle.likeness(old_print, new_print), 9), round(merkle.likeness(old_print, next_print), 9), ",".join(f"{a}:{b}" for a, b in merkle.changed_spans(t, new))))
    have = [(x["doc_id"], x["n_chars"], x["edited_sha256"], x["fingerprint"], x["edited_fingerprint"], round(x["near_edited"], 9), round(x["near_next"], 9), x["edits"]) for x in got]
    assert sorted(want, key=str) == sorted(have, key=str)


def test_registered_fingerprints_and_odd_ids(spark, sf):
    docs = [(x["doc_id"], x["text"]) for x in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    check_edits(docs, queries.op6_merkle(spark, sf).collect())
    rows = [((1 << 60) + i, f"line {i}\n\nmore {i % 3} words here\nand there") for i in range(120)] + [(None, "a null id"), (None, None), ((1 << 60) + 5, "a tie"), ((1 << 60) + 119, "the greatest again")]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    check_edits(rows, merkle.fingerprint_edits(df, rows_in_range=10).collect())
    none = [(None, "b"), (None, "a"), (None, None)]
    check_edits(none, merkle.fingerprint_edits(spark.createDataFrame(none, "doc_id long, text string")).collect())


def test_branches_locate_the_edit():
    old = "\n".join(f"paragraph {i} has some words of its own, number {i * i}" for i in range(300))
    new = old.replace("number 22500", "number 99999")
    spans = merkle.changed_spans(old, new)
    assert len(spans) == 1 and spans[0][0] <= new.index("99999") < spans[0][1] and spans[0][1] - spans[0][0] < 120
    a, b = (merkle.decode(f) for f in merkle.fingerprints([old, new]))
    assert len(merkle._alone(a.sections, b.sections).nonzero()[0]) == 1 and merkle.tree_likeness(a, b) > 0.99
    assert merkle.changed_spans(old, old) == [] and merkle.likeness(*merkle.fingerprints(["", ""])) == 1.0


@pytest.mark.parametrize("method", (0, 1))
def test_flac_reads_escaped_partitions_and_both_parameter_sizes(method):
    samples = [int(40 * np.sin(i / 9)) for i in range(192)]
    e = np.diff(np.array(samples))
    bits = "0" + format(9, "06b") + "0" + format(samples[0] & 255, "08b") + format(method, "02b") + "0010"
    wide, at = 4 + method, 0
    for part in range(4):
        n = 48 - (part == 0)
        if part % 2:  # escaped: six bits a sample
            bits += "1" * wide + format(6, "05b") + "".join(format(int(v) & 63, "06b") for v in e[at : at + n])
        else:
            bits += format(2, f"0{wide}b")
            for v in e[at : at + n]:
                u = 2 * int(v) if v >= 0 else -2 * int(v) - 1
                bits += "0" * (u >> 2) + "1" + format(u & 3, "02b")
        at += n
    bits += "0" * (-len(bits) % 8)
    frame = flac.frame_header(0, 192) + bytes(int(bits[i : i + 8], 2) for i in range(0, len(bits), 8))
    crc = int(flac.crc16_many(np.frombuffer(frame, np.uint8), np.array([0]), np.array([len(frame)]))[0])
    info = (192).to_bytes(2, "big") * 2 + bytes(6) + ((8000 << 44) | (7 << 36) | 192).to_bytes(8, "big") + bytes(16)
    file = b"fLaC\x80" + len(info).to_bytes(3, "big") + info + frame + crc.to_bytes(2, "big")
    assert flac.decode_many([file])[0][0] == bytes(s + 128 for s in samples)


def test_registered_media_and_its_blocks(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    texts = {x["doc_id"]: x["text"] or "" for x in docs.collect()}
    for x in queries.op5_flac(spark, sf).collect():
        payload = flac.payload_of(texts[x["doc_id"]])
        assert x["n_bytes"] == len(texts[x["doc_id"]].encode()) and x["payload_bytes"] == len(payload) and x["payload_bytes"] % 64 == 0
        assert x["payload_sha256"] == hashlib.sha256(payload).hexdigest() and x["tail_crc32"] == zlib.crc32(payload[-64:])
        assert x["n_blocks"] == -(-len(payload) // flac.BLOCK) and x["last_block_start"] == (x["n_blocks"] - 1) * flac.BLOCK
    blocks = flac.pcm_blocks(flac.decode_media(flac.store_texts(docs.where("doc_id < 20")))).collect()
    joined = defaultdict(bytes)
    for b in sorted(blocks, key=lambda b: (b["doc_id"], b["block"])):
        assert len(joined[b["doc_id"]]) == b["sample_start"]
        joined[b["doc_id"]] += bytes(b["pcm"])
    assert joined and all(joined[d] == flac.payload_of(texts[d]) for d in joined)


def test_licences_inside_longer_texts(spark):
    """Whole licences between other text with cue words, wrapped at other places or on one line."""
    t = licenses.TEMPLATES
    r = random.Random(5)
    other = lambda n: " ".join(r.choice(["a walk under the bridge", "terms of trade.", "licensed plumbers and", "software that runs;", "without any fee", "notice the copies"]) for _ in range(n))
    rows = []
    for name in ("MIT-text", "BSD-2-Clause", "Apache-2.0-notice", "GPL-3.0-notice", "ISC", "MIT"):
        body = t[name].split()
        wrapped = "\n".join(" ".join(body[i : i + 7]) for i in range(0, len(body), 7))
        rows += [(name, f"{other(40)}\n{wrapped}\n{other(40)}"), (name, f"{other(60)} {t[name]} {other(30)}"), (name, t[name])]
    rows += [(None, other(200)), (None, ""), (None, None)]
    df = spark.createDataFrame([(i, x) for i, (_, x) in enumerate(rows)], "doc_id long, text string")
    for x in licenses.scan_licenses(df).collect():
        name, text = rows[x["doc_id"]]
        want = licenses.brute_force(text)
        assert want[0] == x["license"], (name, x, want)
        assert want[1] is None or abs(want[1] - x["dice"]) < 0.05, (name, x, want)
        assert name is None or name in x["matches"].split(","), (name, x)


def test_registered_licences_equal_brute_force(spark, sf):
    texts = {x["doc_id"]: x["text"] for x in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    for x in queries.op9_licenses(spark, sf).collect():
        assert x["license"] == licenses.brute_force(texts[x["doc_id"]])[0]


def test_values_of_odd_rows(spark):
    rows = [(1, None), (2, ""), (3, "x"), (4, "1." * 50_000 + " pw " + "z" * 200_000), (5, "equal text of some words"), (5, "equal text of some words"), (None, "no id"), (6, "日本語 \n\n ünï"), (7, "  \t")]
    df = spark.createDataFrame([(i, t, "s", "r", "k", "n") for i, t in rows], "doc_id long, text string, source string, replica string, `__key` string, `__row` string")
    ids = sorted((i is None, i or 0) for i, _ in rows)
    back = lambda out: sorted((x["doc_id"] is None, x["doc_id"] or 0) for x in out)
    private = pii.pseudonymise(df).collect()
    assert sorted(map(str, private)) == sorted(map(str, df.collect()))  # nothing private in them
    found = licenses.scan_licenses(df).collect()
    assert back(found) == ids and all(x["license"] is None and x["matches"] == "" for x in found)
    mixed = mixing.mix_sources(df).collect()
    assert all(x["replica"] >= 1 for x in mixed) and {x["__key"] for x in mixed} <= {"k"}
    packed = packing.pack_documents(df).collect()
    w = packing.WordPieces(packing.default_vocabulary())
    assert sum(x["length"] for x in packed) == sum(len(w.whole(t or "")) + 1 for _, t in rows)
    spans = secrets.scan(df).collect()
    assert back(spans) == ids and all(not x["spans"] for x in spans)
    media = flac.decode_media(flac.store_texts(df)).collect()
    assert back(media) == ids and all(bytes(x["pcm"]) in {flac.payload_of(t) for _, t in rows} for x in media)
    langs = langid.identify(df, langid.learn(df.withColumn("lang", F.when(F.col("doc_id") == 5, "en").when(F.col("doc_id") == 6, "xx")))).collect()
    assert {x["doc_id"]: x["lang_pred"] for x in langs}[1] == "und" and {x["doc_id"]: x["lang_pred"] for x in langs}[5] == "en"
    empty = df.limit(0)
    assert pii.pseudonymise(empty).columns == df.columns and licenses.scan_licenses(empty).collect() == [] == packing.pack_documents(empty).collect() == mixing.mix_sources(empty).collect()


def test_the_whole_pipeline_by_its_stages(spark, sf, tmp_path):
    """run() gives what its stages give when each is written and read again; windows are whole, copies are told apart."""
    docs, counts = spark.read.parquet(f"{sf}/documents.parquet"), {}
    step = docs
    for name, stage in corpus_pipeline.STAGES:
        stage(spark, step, sf).write.parquet(str(tmp_path / name))
        before, step = step, spark.read.parquet(str(tmp_path / name))
        counts[name] = step.count()
        if name == "toxicity":
            score = toxicity.score(before, toxicity.train(before, spark.read.parquet(f"{sf}/labels.parquet")))
            assert sorted(x["doc_id"] for x in step.collect()) == sorted(x["doc_id"] for x in score.where("__score < 0.7").collect())
        if name == "near_duplicates":
            classes = neardup.near_duplicate_classes(before)
            assert step.count() == classes.select("class_id").distinct().count() and step.exceptAll(before).count() == 0
        if name == "pii":
            assert sorted(map(str, step.collect())) == sorted(map(str, pii.pseudonymise(before).collect()))
        if name == "mixing":
            mixed = step
        if name != "packing":
            assert step.columns == docs.columns
    w = packing.WordPieces(packing.default_vocabulary())
    total = sum(len(w.whole(x["text"] or "")) + 1 for x in mixed.collect())
    own = step.groupBy("doc_number").agg(F.sum("length").alias("n"), F.first("doc_tokens").alias("all")).collect()
    assert len(own) == counts["mixing"] and all(x["n"] == x["all"] for x in own) and sum(x["n"] for x in own) == total
    assert corpus_pipeline.run(spark, sf).agg(F.sum("length")).first()[0] == total
