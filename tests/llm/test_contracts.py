"""Each query against a brute-force version on a small table with odd rows."""

import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
from roadmatch import _tokenizer_assets
import pytest
import xxhash
from tokenizers import Tokenizer

from roadmatch.llm import queries

SPACE = re.compile(r"[\x20\x09-\x0D]+")


def sha(text):
    return hashlib.sha256(text.encode()).hexdigest()


def words(text):
    return [w for w in SPACE.split((text or "").translate({c: c + 32 for c in range(65, 91)})) if w]


def run(spark, name, folder):
    own = queries.queries()
    return [tuple(r) for r in own[next(k for k in own if k.startswith(name))](spark, folder).collect()]


def alike(got, want):
    key = lambda r: tuple((x is None, str(x)) for x in r)
    assert sorted(got, key=key) == sorted(want, key=key)


def test_op1(spark, given):
    folder, rows = given
    lib = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    at, want = 0, []
    for d, t in sorted(((r[0], r[1] or "") for r in rows), key=lambda r: (r[0] is not None, r[0] or 0, r[1])):
        ids = [*lib.encode(t, add_special_tokens=False).ids, 2]
        want.append((d, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        at += len(ids)
    alike(run(spark, "op1_", folder), want)


def base_secrets(t):
    out = [(m.start(), 0, m.end()) for m in re.finditer(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", t, re.I | re.A) if len(m[2]) >= 6]
    out += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 20]
    return sorted(out + [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 24])


def test_op2(spark, given):
    folder, rows = given
    want = []
    for r in rows:
        s = base_secrets(r[1] or "")
        n = Counter(k for _, k, _ in s)
        want.append((r[0], n[0], n[1], n[2], sha(",".join(f"{('assign', 'access', 'hex')[k]}:{a}:{b}" for a, k, b in s))))
    got = run(spark, "op2_", folder)
    alike([g[:5] for g in got], want)
    more = " ".join(g[5] for g in got)
    assert "signed_token:" in more and "pem_key:" in more and more.count("der_key:") == 3


def test_op3(spark, given):
    folder, _ = given
    turns = defaultdict(list)
    for r in spark.read.parquet(f"{folder}/conversations.parquet").collect():
        turns[r.conv_id].append((r.turn, r.role, r.text or ""))
    said = "</s>[INST] ok [/INST]"
    turns[-7] = [(0, "user", said), (1, "assistant", said)]
    want = []
    for c, own in turns.items():
        own.sort()
        loss = "".join(t for _, r, t in own if r == "assistant")
        want.append((c, len(own), sha("".join(f"{r}\n{t}\n" for _, r, t in own)), len(loss), sha(loss)))
    got = run(spark, "op3_", folder)
    alike([g[:5] for g in got], want)
    assert all(g[5] > g[3] for g in got)


def test_op4(spark, given):
    folder, rows = given
    groups = defaultdict(list)
    for r in rows:
        groups[SPACE.sub(" ", r[1] or "")].append(r[0])
    want = []
    for t, ids in groups.items():
        keep = min((i for i in ids if i is not None), default=None)
        kept = False
        for i in sorted(ids, key=lambda i: (i is None, i or 0)):
            first = i == keep and not kept
            kept |= first
            want.append((i, keep, len(ids), first, sha(t)))
    alike(run(spark, "op4_", folder), want)


def simhash(t, k=3):
    w = words(t)
    runs = [" ".join(w[i : i + k]) for i in range(len(w) - k + 1)] or ([" ".join(w)] if w else [])
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in runs]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def components(fps, radius=2):
    root = list(range(len(fps)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= radius:
                root[find(i)] = find(j)
    return [find(i) for i in range(len(fps))]


def test_op5(spark, given):
    folder, rows = given
    fps = [simhash(r[1]) for r in rows]
    comp = components(fps)
    least = {c: min((r[0] for r, x in zip(rows, comp, strict=True) if x == c and r[0] is not None), default=None) for c in set(comp)}
    alike(run(spark, "op5_", folder), [(r[0], f"{f:016x}", least[c]) for r, f, c in zip(rows, fps, comp, strict=True)])


def test_op6(spark, given):
    folder, rows = given
    lib = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = []
    for r in rows:
        ids = lib.encode(r[1] or "", add_special_tokens=False).ids
        want.append((r[0], len(ids), sha(",".join(map(str, ids))), sha(lib.decode(ids, skip_special_tokens=False))))
    alike(run(spark, "op6_", folder), want)


def crc(d, m):
    return zlib.crc32(("" if d is None else str(d)).encode()) % m


def test_op7(spark, given):
    folder, rows = given
    lang = {r[0]: r[2] for r in rows}
    got = run(spark, "op7_", folder)
    assert len(got) == len(rows)
    assert all(g[1] == (crc(g[0], 3) == 1) and 0 <= g[3] <= 1 for g in got)
    told = [(g[2], lang[g[0]]) for g in got if g[1] and g[0] is not None and g[0] < 100_000]
    assert sum(a == b for a, b in told) >= 0.95 * len(told)
    by = {g[0]: g[2] for g in got}
    assert [by[100_000 + i] for i in range(3)] == ["und"] * 3 and {g[2] for g in got} <= {"en", "fr", "de", "es", "und"}


def test_op8(spark, given):
    folder, rows = given
    held = [crc(r[0], 7) == 2 for r in rows]
    tokens = [[*words(r[1]), "\n"] for r in rows]
    c = Counter(w for t, h in zip(tokens, held, strict=True) if not h for w in t)
    n, v = sum(c.values()), len(c)
    want = [(r[0], h, len(t), sum(w in c for w in t), n, round(sum(math.log10((c[w] + 1) / (n + v + 1)) for w in t), 6)) for r, h, t in zip(rows, held, tokens, strict=True)]
    got = run(spark, "op8_", folder)
    alike([(*g[:5], round(g[5], 6)) for g in got], want)
    held_out = [g for g in got if g[1] and g[0] is not None and g[0] < 100_000]  # without the odd rows, of one unknown word each
    own, base = (sum(g[i] for g in held_out) for i in (6, 5))
    assert 0 > own > base  # better than add-one on held-out texts


def luhn(d):
    return sum(int(x) if i % 2 == 0 else (int(x) * 2 - 9 * (int(x) > 4)) for i, x in enumerate(reversed(d))) % 10 == 0


def base_pii(t):
    num = lambda s: re.sub("[^0-9]", "", s)
    out = [(m.start(), 0, m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)] if re.search(r"[A-Za-z0-9]@", t) else []
    out += [(m.start(), 1, m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(x) <= 255 for x in m[0].split("."))]
    out += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t) if 14 <= len(num(m[0])) <= 19 and luhn(num(m[0]))]
    return sorted(out + [(m.start(), 3, m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 10 <= len(num(m[0])) <= 15])


def test_op9(spark, given):
    folder, rows = given
    want = []
    for r in rows:
        s = base_pii(r[1] or "")
        n = Counter(k for _, k, _ in s)
        want.append((r[0], *(n[k] for k in range(4)), sha(",".join(f"{('email', 'ip', 'card', 'phone')[k]}:{a}:{b}" for a, k, b in s))))
    alike([g[:6] for g in run(spark, "op9_", folder)], want)


def test_op9_contexts(spark):
    from roadmatch.llm.pii_bootstrap import find_personal_data

    rows = [(i, f"some text where contact line +1 (555) 010-99{i:02d} ends here") for i in range(8)]
    # Most identifiers of the context are unseen: 8 seeds, 12 others; numbers and other contexts are left alone.
    rows += [(50 + i, f"again contact line 77-A-88123{i:02d} ends now") for i in range(12)] + [(90, "other words 77-B-1234567 here"), (91, "a contact line 12 ends"), (92, "x" * 500 + "line 77-C-1 y")]
    got = {r.doc_id: r for r in find_personal_data(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert all(got[50 + i].spans == "context:19:31" for i in range(12)) and all(got[i].n_phone == 1 for i in range(8))
    assert not any(got[i].n_context for i in (90, 91, 92))


def test_op9_finds_hidden_seeds_again(spark):
    """A fifth of the seeds is hidden in texts with and without telling contexts: share found again, and false finds."""
    import random

    from pyspark.sql import functions as F
    from roadmatch.llm.pii_bootstrap import find_personal_data

    rng = random.Random(4)
    word = lambda: "".join(rng.choices("abcdefghij", k=5))
    leads = ["please call", "reach me at", "sent from", "phone number"]
    rows = []
    for i in range(400):
        lead = rng.choice(leads) if i < 300 else f"{word()} {word()}"
        rows.append((i, f"{word()} {word()} {lead} +1 (555) {rng.randrange(100, 999)}-{rng.randrange(1000, 9999)} {word()} {word()} chapter {rng.randrange(1, 400)} of {word()} order {word()} X{rng.randrange(10**6)} {word()}"))
    hidden = F.pmod(F.xxhash64("value"), F.lit(5)) == 0
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = find_personal_data(docs, hidden=hidden).collect()
    values = spark.createDataFrame([(i, "+1 " + t.split("+1 ")[1][:14]) for i, t in rows], "doc_id long, value string")
    hid = {r.doc_id for r in values.where(hidden).collect()}
    told = hid & set(range(300))
    again = {r.doc_id for r in got if r.n_context}
    assert len(told) > 40 and len(told & again) >= 0.95 * len(told) and not again - told


def test_op9_scores_by_plain_rounds(spark):
    """The graph's scores against the same rounds in plain Python."""
    import random

    from roadmatch.llm.pii_bootstrap import scored

    rng = random.Random(6)
    kind = {f"v{i}": (i % 4 == 0, i % 4 == 1) for i in range(60)}
    edges = sorted({(f"p{rng.randrange(15)}", f"v{rng.randrange(60)}") for _ in range(200)})
    df = spark.createDataFrame([(p, v, *kind[v]) for p, v in edges], "pattern string, value string, seed boolean, harmless boolean")
    patterns, values = scored(df)
    score = {v: float(kind[v][0]) for _, v in edges}

    def trust():
        out = {}
        for p in {p for p, _ in edges}:
            own = [v for q, v in edges if q == p]
            gain = sum(1.0 if kind[v][0] else 0.0 if kind[v][1] else 0.5 * score[v] for v in own)
            out[p] = gain / (gain + sum(kind[v][1] for v in own) + 1)
        return out

    for _ in range(200):
        t = trust()
        score = {v: 1.0 if kind[v][0] else 0.0 if kind[v][1] else 1 - math.prod(1 - t[p] for p, w in edges if w == v) for v in score}
    assert {r.value: r.score for r in values.collect()} == pytest.approx(score, abs=5e-3)
    assert {r.pattern: r.trust for r in patterns.collect()} == pytest.approx(trust(), abs=5e-3)


def test_op10(spark, given):
    from roadmatch.llm.decontaminate import RATE, Q, canonical

    folder, rows = given
    items = [(r.item_id, canonical(r.text)) for r in spark.read.parquet(f"{folder}/benchmark.parquet").collect()]
    got = {(g[0], g[1]): g[2] for g in run(spark, "op10_", folder)}

    def least(p, t):
        row = np.zeros(len(t) + 1, np.int64)
        step = np.arange(len(t) + 1)
        tc = np.frombuffer(t.encode("utf-32-le"), "<u4")
        for i, ch in enumerate(p):
            new = np.r_[i + 1, np.minimum(row[:-1] + (tc != ord(ch)), row[1:] + 1)]
            row = np.minimum.accumulate(new - step) + step
        return int(row.min())

    want = {}
    for r in rows[:120]:
        t = canonical(r[1])[:30_000]
        for i, p in items:
            k = max(min(int(len(p) * RATE), (len(p) - Q) // Q), 0)
            if p[: len(p) // 2] in t or p[len(p) // 2 :] in t or r[0] % 40 == 0 and len(t) < 3000:
                if (e := least(p, t)) <= k:
                    want[r[0], i] = e
    ids = {r[0] for r in rows[:120]}
    assert {k: e for k, e in got.items() if k[0] in ids} == want


def test_op10_edits(spark):
    from roadmatch.llm.decontaminate import contaminated

    p = "the quick brown fox jumps over the lazy dog while seven wizards brew potions in the old quiet tower at night"
    docs = [(1, "lead in " + p + " tail"), (2, p.replace("quick", "quikc").replace("potions", "portion")), (3, p[:60]), (4, None), (5, ""), (6, p[20:] + p[:20]), (7, "x" * 3000 + p.upper() + "y" * 3000)]
    got = {r.doc_id: r.edits for r in contaminated(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame([(9, p), (10, None), (11, ""), (12, "tail")], "item_id long, text string")).where("item_id = 9").collect()}
    assert got[1] == 0 and got[7] == 0 and 0 < got[2] <= 10 and not {3, 4, 5, 6} & got.keys()


def test_pipeline(spark, given):
    import corpus_pipeline
    from roadmatch.llm.decontaminate import canonical

    folder, rows = given
    kept = [r for r in rows if re.search(r"[^\W\d_]", r[1] or "")]
    best = {}
    for r in kept:
        t = SPACE.sub(" ", r[1])
        if t not in best or (r[0] is not None and (best[t][0] is None or r[0] < best[t][0])):
            best[t] = r
    kept = list(best.values())
    runs = [{" ".join(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for w in (words(r[1]) for r in kept)]
    alike_to = [max((len(a & b) / len(a | b) for j, b in enumerate(runs) if kept[j][0] < kept[i][0] and (a & b)), default=0) for i, a in enumerate(runs)]
    items = [canonical(r.text) for r in spark.read.parquet(f"{folder}/benchmark.parquet").collect()]
    exact = {r[0] for r in kept if any(p in canonical(r[1]) for p in items)}
    got = {r.doc_id: r.token_ids for r in corpus_pipeline.run(spark, folder).collect()}
    assert not exact & got.keys() and got.keys() <= {r[0] for r in kept}
    assert not {r[0] for r, s in zip(kept, alike_to, strict=True) if s >= 0.9} & got.keys()
    clean = {r[0] for r, s in zip(kept, alike_to, strict=True) if s < 0.7} - exact
    assert len(clean - got.keys()) <= 3  # near occurrences of passages
    lib = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    text = {r[0]: r[1] for r in kept}
    assert all(lib.encode(text[d], add_special_tokens=False).ids == ids for d, ids in got.items())


@pytest.mark.parametrize("name", [*queries.queries()])
def test_empty_tables(spark, nothing, name):
    got = queries.queries()[name](spark, nothing).collect()
    assert len(got) == (1 if name.startswith("op3") else 0)


def test_alike_documents(spark):
    """Edited copies are joined to the first; documents that share little are not; a long chain of copies is one group."""
    import random

    from roadmatch.llm.simhash_dedup import one_of_each, similar_groups

    rng = random.Random(3)
    word = lambda: "".join(rng.choices("abcdefghij", k=6))
    base = [word() for _ in range(400)]
    rows = [(0, " ".join(base))]
    for i in range(1, 40):
        own = list(base)
        own[rng.randrange(400)] = word()
        rows.append((i, " ".join(own)))
    rows += [(100 + i, " ".join(word() for _ in range(300))) for i in range(40)]
    rows += [(200, " ".join(base[:200] + [word() for _ in range(200)])), (300, None), (301, ""), (302, "one two")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    groups = {r.doc_id: r.component_id for r in similar_groups(df).collect()}
    assert all(groups[i] == 0 for i in range(40)) and all(groups[i] == i for i in [*range(100, 140), 200, 302]) and groups[301] == 300
    assert {r.doc_id for r in one_of_each(df).collect()} == {0, *range(100, 140), 200, 300, 302}


def test_extra_columns_with_clashing_names(spark):
    """Stages keep other columns, also where their names are those that a stage uses itself."""
    import corpus_pipeline

    names = ["doc_id", "text", "lang", "source", "n_chars", "kept", "fp", "key", "n", "p", "t", "row", "lang_pred", "score", "token_ids", "component_id", "gone_id"]
    df = spark.createDataFrame([(i, f"some words of text number {i} are here", "en", *(["x"] * (len(names) - 3))) for i in range(6)], ", ".join(f"{c} {'long' if c == 'doc_id' else 'string'}" for c in names))
    for name, stage in corpus_pipeline.STAGES:
        got = stage(spark, df, "/root/testdata/sf0.001")
        assert got.count() == 6 and got.columns[: len(names)] == names, name
