"""Edge cases and brute-force versions of the operators on documents."""

import hashlib
import random
import re
import struct
import zlib
from collections import Counter, defaultdict

import numpy as np
from hetgrid import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from hetgrid.llm import licenses, line_dedup, near_dedup, packing, piece_sampling, quality, secrets, toxicity
from hetgrid.llm.common import components

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
WORD_BPE = _tokenizer_assets.path("word_bpe_49k.json")
PIECES = _tokenizer_assets.path("piece_bpe_32k.model")
#: Names that the operators use inside.
CLASHING = ["k", "key", "keys", "mark", "_mark", "comp", "rank", "spans", "score", "predicted", "kept", "p", "v", "a", "b", "found", "norm", "ids", "part", "hash", "live", "held_out", "row", "size", "sig", "head", "line_no"]


def prose(rnd, n):
    return " ".join(rnd.choice(["alpha", "beta", "gamma", "delta", "omega", "sigma", "kappa", "theta"]) + str(rnd.randint(0, 400)) for _ in range(n))


@pytest.fixture(scope="module")
def rows():
    rnd = random.Random(5)
    base = prose(rnd, 120)
    words = base.split(" ")
    near = " ".join(words[:60] + ["changed"] + words[61:])
    long = prose(rnd, 20_000)
    secret = 'token = "0123456789abcdef01234567"'
    out = [
        (0, base, "en", "s0", 1), (1, base, "en", "s1", 1), (2, near, "en", None, 1), (3, None, None, None, None), (4, "", "en", "s0", 0),
        (5, " \n\t ", "en", "s0", 4), (6, "one", "en", "s0", 3), (7, long, "en", "s0", 1), (8, base + "\n" + base + "\n\nshort line", "en", "s0", 1),
        (None, "a row without id\n" + secret, "en", "s0", 1), (9, "say " + secret + " é😀 AKIA" + "A1" * 9, "en", "s1", 1), (10, "bare 0123456789abcdef01234567 é again", "en", "s2", 1),
        (11, prose(rnd, 80), "en", "s0", 1), (11, prose(rnd, 80), "en", "s0", 1), (12, "x" * 30_000, "en", "s0", 1), (13, base.upper(), "en", "s0", 1),
    ]
    return [*out, out[12]]


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(i, int(i % 3 > 0), int(i == 2)) for i in range(12)] + [(None, 1, 1), (5, None, None)], "doc_id long, quality int, toxic int")


OPERATORS = {
    "line_dedup": lambda d, n: line_dedup.judge_lines(d),
    "drop_lines": lambda d, n: line_dedup.drop_repeated_lines(d),
    "secrets": lambda d, n: secrets.report(d),
    "redact": lambda d, n: secrets.redact(d),
    "packing": lambda d, n: packing.pack(d, WORD_BPE),
    "quality": lambda d, n: quality.judge(d, n),
    "licenses": lambda d, n: licenses.match(d, licenses.notices(d.sparkSession)),
    "near_dedup": lambda d, n: near_dedup.near_duplicates(d),
    "pieces": lambda d, n: piece_sampling.sample_segmentations(d, PIECES),
    "toxicity": lambda d, n: toxicity.classify(d, n),
}


@pytest.mark.parametrize("name", OPERATORS)
def test_empty_tables_and_clashing_columns(spark, docs, labels, name):
    run = OPERATORS[name]
    assert run(spark.createDataFrame([], SCHEMA), labels).count() == 0
    plain = run(docs, labels.limit(0)).count()
    wide = docs.select("*", *[F.lit(1).alias(c) for c in CLASHING])
    assert run(wide, labels.limit(0)).count() == plain


def test_components_match_union_find(spark):
    rnd = random.Random(3)
    pairs = [(rnd.randint(0, 400), rnd.randint(0, 400)) for _ in range(260)] + [(1000 + i, 1001 + i) for i in range(40)]
    parent = {}

    def find(x):
        while parent.setdefault(x, x) != x:
            x = parent[x]
        return x

    for a, b in pairs:
        a, b = find(a), find(b)
        parent[max(a, b)] = min(a, b)
    got = {r["v"]: r["p"] for r in components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    assert got == {x: find(x) for x in parent if find(x) != x}


def brute_components(sets, percent):
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for n, i in enumerate(ids):
        for j in ids[:n]:
            both = len(sets[i] & sets[j])
            if both and 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both):
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def test_near_duplicates_match_brute_force(spark):
    rnd = random.Random(9)
    texts = {}
    for group in range(12):
        words = prose(rnd, rnd.randint(8, 200)).split(" ")
        for _ in range(rnd.randint(1, 14)):
            copy = list(words)
            for _ in range(rnd.randint(0, max(1, len(words) // 14))):
                copy[rnd.randrange(len(copy))] = f"edit{rnd.randint(0, 10**6)}"
            texts[len(texts)] = " ".join(copy)
    got = near_dedup.near_duplicates(spark.createDataFrame(list(texts.items()), "doc_id long, text string"), words=2)
    got = {r["doc_id"]: r for r in got.collect()}
    sets = {i: {tuple(w) for w in zip(t.split(" "), t.split(" ")[1:], strict=False)} for i, t in texts.items()}
    wanted = brute_components(sets, 80)
    assert {i: r["component_id"] for i, r in got.items()} == wanted
    assert all(r["n_shingles"] == len(sets[i]) and r["kept"] == (wanted[i] == i) for i, r in got.items())


def test_near_duplicates_edge_cases(docs):
    got = near_dedup.near_duplicates(docs, words=2).collect()
    by = defaultdict(list)
    for r in got:
        by[r["doc_id"]].append(r)
    assert len(got) == 17
    assert [by[i][0]["component_id"] for i in (0, 1, 2, 13)] == [0, 0, 0, 0]
    assert all(by[i][0]["n_shingles"] == 0 and by[i][0]["kept"] for i in (3, 4, 5))
    assert by[6][0]["n_shingles"] == 1 and by[7][0]["kept"]
    assert by[None][0]["component_id"] is None and by[None][0]["kept"]
    assert len({r["component_id"] for r in by[11]}) == 1


def test_least_matches_follow_the_posterior():
    looks = near_dedup.least_matches(125, 25, 80, 1e-6)
    assert [k for k, _ in looks] == [25, 50, 75, 100, 125]
    rng = np.random.default_rng(0)
    for k, m in looks:
        draws = rng.beta(m + 1, k - m + 1, 200_000)
        assert (draws >= 0.8).mean() < 1e-3  # about 1e-6 at the bound


def test_lines_match_brute_force(spark):
    rnd = random.Random(4)
    base = [prose(rnd, rnd.randint(1, 25)) for _ in range(15)]
    docs = []
    for i in range(40):
        lines = []
        for _ in range(rnd.randint(1, 5)):
            line = rnd.choice(base)
            if rnd.random() < 0.4:
                at = rnd.randrange(len(line))
                line = line[:at] + "z" + line[at + 1 :]
            lines.append(line if rnd.random() < 0.8 else "")
        docs.append((i, "\n".join(lines)))
    sets, first, want = {}, {}, {}
    for i, t in docs:
        for n, line in enumerate(t.split("\n")):
            if line:
                sets[line] = {line[k : k + 5] for k in range(len(line) - 4)} or {line}
    names = {line: n for n, line in enumerate(sorted(sets))}
    comp = brute_components({names[x]: s for x, s in sets.items()}, 80)
    for i, t in docs:
        for n, line in enumerate(t.split("\n")):
            if line:
                c = comp[names[line]]
                first.setdefault(c, (i, n))
                want[i, n] = first[c]
    got = line_dedup.judge_lines(spark.createDataFrame(docs, "doc_id long, text string")).collect()
    assert {(r["doc_id"], r["line_no"]): (r["first_doc_id"], r["first_line_no"]) for r in got} == want
    assert all(r["kept"] == ((r["doc_id"], r["line_no"]) == (r["first_doc_id"], r["first_line_no"])) for r in got)


def test_dropped_lines(docs):
    out = line_dedup.drop_repeated_lines(docs).collect()
    by = defaultdict(list)
    for r in out:
        by[r["doc_id"]].append(r)
    assert {0, 1, 2, 13} & set(by) == {0}  # whole copies go, near ones too
    assert by[8][0]["text"] == "\nshort line" and by[8][0]["n_chars"] == len("\nshort line")
    assert by[3][0]["text"] is None and by[4][0]["text"] == "" and by[5][0]["text"] == " \n\t "
    assert out[0].__fields__ == ["doc_id", "text", "lang", "source", "n_chars"]


def spans(text):
    kinds = {
        "assign": (r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
        "access": ("AKIA[A-Z0-9]+", 0, 20),
        "hex": ("[0-9a-f]+", 0, 24),
    }
    out = []
    for rank, (kind, (pattern, group, least)) in enumerate(kinds.items()):
        out += [(m.start(), rank, kind, m.end()) for m in re.finditer(pattern, text or "") if len(m[group]) >= least]
    return ",".join(f"{k}:{a}:{b}" for a, _, k, b in sorted(out))


def test_secrets_match_brute_force(spark, rows):
    rnd = random.Random(6)
    parts = ["token=", "Password : '", "api_key:", "secret=secret=", "abc", "ab12cd", "=", ":", " ", '"', "é", "😀", "0123456789abcdef" * 2, "AKIA", "AKIAAKIA", "Z9" * 9, "\n", "token=token:abcdefg"]
    more = [(100 + i, "".join(rnd.choice(parts) for _ in range(rnd.randint(1, 25))), "en", f"s{i % 5}", 1) for i in range(300)]
    texts = [(r[0], r[1]) for r in rows] + [(m[0], m[1]) for m in more]
    got = secrets.report(spark.createDataFrame([*rows, *more], SCHEMA)).collect()
    want = Counter((i, hashlib.sha256(spans(t).encode()).hexdigest()) for i, t in texts)
    assert Counter((r["doc_id"], r["base_sha256"]) for r in got) == want


def test_ownership_separates_examples_from_live_values(spark):
    live, shared = "a1" * 12, "b2" * 12
    docs = [(i, f'token = "{shared}"', "en", f"s{i}", 1) for i in range(3)] + [(9, f'token = "{live}"', "en", "s0", 1), (10, f"see {live} there", "en", "s1", 1), (11, f"copy zz-{live}", "en", "s1", 1)]
    df = spark.createDataFrame(docs, SCHEMA)
    got = {r["doc_id"]: r for r in secrets.report(df).collect()}
    assert got[0]["n_example"] == 2 and got[0]["n_live"] == 0 and got[9]["n_live"] == 2
    text = {r["doc_id"]: r["text"] for r in secrets.redact(df).collect()}
    assert text[9] == secrets.REDACTED + '"' and shared in text[0] and live not in text[10] and text[10].startswith("see ")


def test_reuse_of_a_live_value_without_hex(spark):
    value = "Zx9-Qw8_Er7-Ty6_Ui5"
    df = spark.createDataFrame([(0, f"secret: {value}", "en", "s0", 1), (1, f"use {value} now", "en", "s0", 1)], SCHEMA)
    got = {r["doc_id"]: r for r in secrets.report(df).collect()}
    assert got[1]["spans"] == f"reuse:4:{4 + len(value)}" and got[1]["n_assign"] == 0


def test_packing_is_the_tokenizers_own_ids(spark, rows):
    from tokenizers import Tokenizer

    tokenizer, known = Tokenizer.from_file(WORD_BPE), packing.WordIds(WORD_BPE)
    rnd = random.Random(1)
    alphabet = [*"abcXYZ019'.,!?#-_ \t\n\r\x0b\x1c", "é", "É", "ß", "İ", "ſ", "ŉ", "×", "µ", "½", "中", "́", "<|endoftext|>", "'LL", "\xa0", " ", "Σ", "😀", "ﬁ", "\x85"]
    for _ in range(3000):
        text = "".join(rnd.choice(alphabet) for _ in range(rnd.randint(0, 12)))
        assert known.of(text) == b"".join(struct.pack("<I", i) for i in tokenizer.encode(text, add_special_tokens=False).ids), repr(text)
    df = spark.createDataFrame(rows, SCHEMA)
    got = packing.pack(df, WORD_BPE, with_ids=True).collect()
    assert len({r["sequence_id"] for r in got}) == len(got) and sorted(r["sequence_id"] for r in got) == list(range(len(got)))
    assert all(r["offset"] == 0 and r["length"] & (r["length"] - 1) == 0 and r["length"] <= 2048 for r in got)
    assert all(zlib.crc32(r["ids"]) == r["ids_crc32"] and len(r["ids"]) == 4 * r["length"] for r in got)
    seven = sorted((r["start"], r["ids"]) for r in got if r["doc_id"] == 7)
    text = next(r[1] for r in rows if r[0] == 7)
    assert b"".join(x for _, x in seven) == known.of(text) + b"\1\0\0\0"


def test_quality_statistics_match_brute_force():
    rnd = random.Random(2)
    for _ in range(300):
        text = "".join(rnd.choice(["a", "b ", "a b c ", "#", "\n", "\t", "\x0b", "é", "a b c\n", "|", "\x1c", "9."]) for _ in range(rnd.randint(0, 60)))
        words = re.findall(r"[^\x20\x09-\x0D]+", text)
        windows = Counter(zip(words, words[1:], words[2:], strict=False))
        covered = {p for k in range(len(words) - 2) for p in (k, k + 1, k + 2) if windows[tuple(words[k : k + 3])] > 1}
        lines, seen = 0, set()
        for line in text.split("\n"):
            if re.search(r"[^\x20\x09-\x0D]", line):
                lines += line in seen
                seen.add(line)
        want = (len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), lines, len(covered))
        assert quality.statistics(text)[:5] == want


def test_isolation_forest_isolates():
    rng = np.random.default_rng(0)
    usual, odd = rng.normal(0, 1, (500, 3)), rng.normal(8, 1, (10, 3))
    forest = quality.Forest(np.concatenate([usual, odd]))
    assert forest.score(odd).min() > np.quantile(forest.score(usual), 0.97)


def test_license_matches_brute_force(spark):
    texts = [(0, "Released under the MIT License."), (1, "Text.\nReleased under MIT License\nAll rights reserved!"), (2, None), (3, ""), (4, "word"), (5, "This is licensed under the Apache License, Version 2.0"), (5, "All rights reserved.")]
    df = spark.createDataFrame(texts, "doc_id long, text string")

    def bigrams(t):
        w = [x for x in re.split(r"[\W_]+", t.lower()) if x]
        return set(zip(w, w[1:], strict=False))

    want = Counter()
    for i, t in texts:
        parts = (t or "").split("\n")
        for unit, part in enumerate([t or "" if len(parts) > 1 else "", *parts]):
            for k, (_, wording) in enumerate(licenses.NOTICES):
                a, b = bigrams(part), bigrams(wording)
                if a and 200 * len(a & b) >= 80 * (len(a) + len(b)):
                    want[i, unit, k] += 1
    got = licenses.match(df, licenses.notices(spark)).collect()
    assert Counter((r["doc_id"], r["unit"], r["template_id"]) for r in got) == want


def test_pieces_are_lossless_reproducible_and_drawn_by_weight(spark, rows):
    df = spark.createDataFrame(rows, SCHEMA)
    one = piece_sampling.sample_segmentations(df.repartition(5), PIECES).collect()
    two = piece_sampling.sample_segmentations(df.coalesce(1), PIECES).collect()
    assert Counter((r["doc_id"], r["ids_crc32"]) for r in one) == Counter((r["doc_id"], r["ids_crc32"]) for r in two)
    assert all(r["lossless"] for r in one if r["n_pieces"] is not None) and sum(r["ids"] is None for r in one) == 1
    lattice = piece_sampling.Lattice(PIECES)
    word, paths = "▁hello", {}

    def walk(at, ids, weight):
        if at == len(word):
            paths[ids] = weight
        for to in range(at + 1, len(word) + 1):
            if (p := lattice.pieces.get(word[at:to])) is not None:
                walk(to, (*ids, p), weight * lattice.weight[p])

    walk(0, (), 1.0)
    n = 40_000
    drawn = Counter(tuple(x.tolist()) for x in lattice.sample(["hello"] * n, [piece_sampling.seed_of(k, 0) for k in range(n)]))
    total = sum(paths.values())
    for ids, weight in paths.items():
        share = weight / total
        assert abs(drawn[ids] / n - share) < 5 * (share * (1 - share) / n) ** 0.5 + 1e-3
    for text in ("▁ literal ▁▁", "  two  spaces ", "line\nfeed\t", "①é中😀" * 50, "x" * 5000, ""):
        ids = lattice.sample([text], [1])[0]
        assert (lattice.decode(ids) if len(ids) else "") == text


def test_toxicity_learns_and_mentions_cost_nothing():
    rnd = random.Random(8)
    names = ["filler" + str(i) for i in range(200)]
    texts, marks = [], []
    for k in range(600):
        toxic = k % 4 == 0
        words = rnd.sample(names, 30) + (["vilewordish"] * toxic) + (["women"] if rnd.random() < (0.9 if toxic else 0.05) else [])
        texts.append(" ".join(words) + ".")
        marks.append(float(toxic))
    known = toxicity.Known()
    sets = [np.sort(np.fromiter(known.of(t), np.int32)) for t in texts]
    pairs = toxicity.carriers()
    for t in texts:
        pairs.update(toxicity.swaps(t))
    plain = toxicity.fit_rows(sets, np.array(marks), pairs, (150, 450), counterfactual=0.0)
    fair = toxicity.fit_rows(sets, np.array(marks), pairs, (150, 450), counterfactual=5.0)
    neutral, vile = "women filler1 filler2", "vilewordish filler1 filler2"
    assert fair.scorer()(neutral) < plain.scorer()(neutral)
    assert fair.scorer()(neutral) < 0.3 <= fair.scorer()(vile)


def test_toxicity_holds_out_by_crc(spark, docs, labels):
    got = toxicity.classify(docs, labels).collect()
    for r in got:
        assert r["held_out"] == (r["doc_id"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2)
        assert 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3)


def test_pipeline_stages(spark, docs, labels, tmp_path):
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    labels.write.parquet(str(tmp_path / "labels.parquet"))
    read = spark.read.parquet(str(tmp_path / "documents.parquet"))
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before, read = read, stage(spark, read, str(tmp_path))
        assert read.columns == before.columns, name
    packed = corpus_pipeline.run(spark, str(tmp_path))
    ids = {r["doc_id"] for r in packed.select("doc_id").distinct().collect()}
    assert {0, 3, 4, 6, 7, None} <= ids and not {1, 2, 13} & ids
