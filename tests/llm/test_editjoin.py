import hashlib
import random

import pytest

from subsetsum.llm.editjoin import bags, drop_repeated_lines, line_keys, line_report, probe_plan, within


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def edited(rng, s, n, letters="abcdé "):
    s = list(s)
    for _ in range(n):
        if not s:
            break
        k = rng.randrange(len(s))
        op = rng.randrange(3)
        if op == 0:
            s[k] = rng.choice(letters)
        elif op == 1:
            s.insert(k, rng.choice(letters))
        else:
            del s[k]
    return "".join(s)


@pytest.mark.parametrize("edits", [1, 2, 3, 4])
def test_banded_distance_equals_plain(edits):
    rng = random.Random(edits)
    for _ in range(4000):
        a = "".join(rng.choice("abc") for _ in range(rng.randrange(0, 14)))
        b = edited(rng, a, rng.randrange(0, 6), "abc") if a and rng.random() < 0.7 else "".join(rng.choice("abc") for _ in range(rng.randrange(0, 14)))
        assert within(a, b, edits) == (distance(a, b) <= edits), (a, b, edits)


@pytest.mark.parametrize("edits", [1, 2, 3])
def test_near_lines_share_a_published_key(edits):
    rng = random.Random(edits)
    lines = []
    for _ in range(600):
        a = "".join(rng.choice("abcdé") for _ in range(rng.randrange(12, 40)))
        lines += [a, edited(rng, a, edits)]
    keys = line_keys(lines, edits)
    own = edits + 1
    for k in range(0, len(lines), 2):
        a, b = keys[k], keys[k + 1]
        assert set(a[:own]) & set(b) or set(b[:own]) & set(a)
        assert abs(bags([lines[k]]).astype(int) - bags([lines[k + 1]])).sum() <= 2 * edits
    assert len(set(probe_plan(edits))) == len(probe_plan(edits))


def brute(docs, edits=2, min_chars=24):
    """Text kept of each document, by comparing all distinct lines."""
    places = {}
    for doc, text in sorted(docs, key=lambda d: d[0]):
        for k, line in enumerate((text or "").split("\n")):
            if len(line.strip()) >= min_chars:
                places.setdefault(line.strip(), (doc, k))
    lines = list(places)
    comp = list(range(len(lines)))
    for i in range(len(lines)):
        for j in range(i):
            if comp[i] != comp[j] and abs(len(lines[i]) - len(lines[j])) <= edits and distance(lines[i], lines[j]) <= edits:
                old, new = comp[i], comp[j]
                comp = [new if c == old else c for c in comp]
    first = {}
    for line, c in zip(lines, comp):
        first[c] = min(first.get(c, places[line]), places[line])
    of = {line: first[c] for line, c in zip(lines, comp)}
    out = {}
    for doc, text in docs:
        keep = [x for k, x in enumerate((text or "").split("\n")) if x.strip() not in of or of[x.strip()] == (doc, k)]
        out[doc] = (len((text or "").split("\n")), len((text or "").split("\n")) - len(keep), "\n".join(keep))
    return out


def corpus(seed):
    rng = random.Random(seed)
    pool = ["".join(rng.choice("abcdefghij   ") for _ in range(rng.choice([5, 23, 24, 30, 45, 70]))) for _ in range(50)]
    docs = []
    for d in range(70):
        lines = []
        for _ in range(rng.randrange(1, 7)):
            line = rng.choice(pool)
            lines.append(edited(rng, line, rng.choice([0, 0, 1, 2, 3])) if rng.random() < 0.6 else "".join(rng.choice("klmnopé ") for _ in range(40)))
        docs.append((d, "\n".join(lines)))
    return docs


def test_report_equals_brute_force(spark):
    docs = [*corpus(1), (900, None), (901, ""), (902, "\n\n"), (903, "x" * 300_000)]
    table = spark.createDataFrame([(d, t, 1, "z") for d, t in docs], "doc_id long, text string, id int, line string")
    want = brute([d for d in docs if d[0] != 903])
    rows = {r.doc_id: r for r in line_report(table).collect()}
    assert len(rows) == len(docs)
    for doc, (n, dropped, kept) in want.items():
        assert (rows[doc].n_lines, rows[doc].n_dropped, rows[doc].kept_sha256) == (n, dropped, hashlib.sha256(kept.encode()).hexdigest()), doc
    assert rows[903].n_dropped == 0


def test_drop(spark):
    line = "This very line is long enough to count."
    docs = [(1, line, 5), (2, line, 5), (3, f"short\n{line}!\nshort", 5), (4, None, None), (5, "", 0), (6, f"{line}\n{line}", 7), (3, f"short\n{line}!\nshort", 5), (None, line + "?", 1)]
    out = drop_repeated_lines(spark.createDataFrame(docs, "doc_id long, text string, n_chars long"))
    got = sorted(((r.doc_id or 0, r.text, r.n_chars) for r in out.collect()), key=str)
    assert got == sorted([(1, line, 5), (3, "short\nshort", 11), (3, "short\nshort", 11), (4, None, None), (5, "", 0)], key=str)
    empty = spark.createDataFrame([], "doc_id long, text string, n_chars long")
    assert drop_repeated_lines(empty).count() == 0


def brute_every_length(docs):
    """(n_lines, n_dropped, text kept) of each document: one edit for each twelve characters of the shorter line, two at most."""
    places = {}
    for doc, text in docs:
        for k, line in enumerate(text.split("\n")):
            if line.strip():
                places.setdefault(line.strip(), (doc, k))
    lines = list(places)
    comp = list(range(len(lines)))
    for i in range(len(lines)):
        for j in range(i):
            bound = min(2, min(len(lines[i]), len(lines[j])) // 12)
            if comp[i] != comp[j] and abs(len(lines[i]) - len(lines[j])) <= bound and distance(lines[i], lines[j]) <= bound:
                old, new = comp[i], comp[j]
                comp = [new if c == old else c for c in comp]
    first = {}
    for line, c in zip(lines, comp):
        first[c] = min(first.get(c, places[line]), places[line])
    of = {line: first[c] for line, c in zip(lines, comp)}
    out = {}
    for doc, text in docs:
        own = text.split("\n")
        keep = [x for k, x in enumerate(own) if not x.strip() or of[x.strip()] == (doc, k)]
        out[doc] = (len(own), len(own) - len(keep), "\n".join(keep))
    return out


def test_every_length_equals_brute_force(spark):
    rng = random.Random(5)
    docs = []
    for n in range(1, 33):
        base = "".join(rng.choice("abcdefghij") for _ in range(n))
        copies = [base, base, *(edited(rng, base, e, "abcdefghij") for e in (1, 1, 1, 2, 2, 3))]
        docs += [(10 * n + k, f"{x}\n\n {x} ") if k == 1 else (10 * n + k, x) for k, x in enumerate(copies)]
    docs += [(1000 + k, f"Ietzte.\n{k}") for k in range(20)]
    table = spark.createDataFrame(docs, "doc_id long, text string")
    rows = {r.doc_id: (r.n_lines, r.n_dropped, r.kept_sha256) for r in line_report(table, every_length=True).collect()}
    assert rows == {d: (n, dropped, hashlib.sha256(kept.encode()).hexdigest()) for d, (n, dropped, kept) in brute_every_length(docs).items()}
    assert all(rows[1000 + k][1] >= 1 for k in range(1, 20))


def test_query_covers_every_length(spark, tmp_path):
    from subsetsum.llm.queries import op9_segment_line_dedup

    spark.createDataFrame([(1, "Ietzte."), (2, "Ietzte.\nof"), (3, "on")], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    assert {r.doc_id: r.n_dropped for r in op9_segment_line_dedup(spark, str(tmp_path)).collect()} == {1: 0, 2: 1, 3: 0}


def test_columns_of_the_operator_s_own_names(spark):
    line = "a line that is long enough to be compared with others"
    docs = spark.createDataFrame([(1, f"{line}\nx", "p", 1), (2, f"{line}\ny", "q", 2)], "doc_id long, text string, _doc string, _CUT int")
    got = sorted(map(tuple, drop_repeated_lines(docs).collect()))
    assert got == [(1, f"{line}\nx", "p", 1), (2, "y", "q", 2)]


def test_places_of_lines_are_kept_without_their_keys(spark):
    from subsetsum.llm.editjoin import line_classes

    docs = spark.createDataFrame([(i, "\n".join(f"line {i % 7} of a text that is long enough, {k}" for k in range(4))) for i in range(20)], "doc_id long, text string")
    lines, classes = line_classes(docs)
    assert spark.read.parquet(lines.inputFiles()[0].rsplit("/", 1)[0]).columns == ["doc_id", "line", "digest"]
    assert lines.count() == 80 and lines.join(classes, "digest").count() == 80
