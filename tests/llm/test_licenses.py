from subsetsum.llm.licenses import TEXTS, document_licenses, match_statements, scan_licenses


def test_inheritance_and_best_template(spark):
    files = [
        ("a/LICENSE", "Licensed under the Apache License, Version 2.0."),
        ("a/b/c/x.py", "no word of it " * 30),
        ("a/b/y.py", "Header. Released under the MIT License. " + "code " * 100),
        ("a/b/z.py", "plain"),
        ("d/e/LICENSE", "This work is licensed under the GNU General Public License, version 3."),
        ("d/e/f/g", None),
        ("d/h", ""),
        ("top", "All rights reserved."),
        ("other", "a licence nobody knows, with words of its own"),
        ("a/b/z.py", "plain"),
    ]
    table = spark.createDataFrame([(*f, "x") for f in files], "path string, text string, license string")
    got = sorted(((r.path, r.own_license, r.license, r.inherited_from) for r in scan_licenses(table).collect()), key=str)
    assert got == sorted(
        [
            ("a/LICENSE", "Apache-2.0", "Apache-2.0", None), ("a/b/c/x.py", None, "Apache-2.0", "a"), ("a/b/y.py", "MIT", "MIT", None),
            ("a/b/z.py", None, "Apache-2.0", "a"), ("a/b/z.py", None, "Apache-2.0", "a"), ("d/e/LICENSE", "GPL-3.0", "GPL-3.0", None),
            ("d/e/f/g", None, "GPL-3.0", "d/e"), ("d/h", None, None, None), ("top", "proprietary", "proprietary", None), ("other", None, None, None),
        ],
        key=str,
    )


def test_given_headers(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir.replace('0.001', '0.01')}/documents.parquet")
    files = docs.selectExpr("cast(doc_id as string) path", "text")
    best = {r.statement: r.license for r in match_statements(files).collect()}
    assert best["Licensed under CC BY-NC 4.0."] == "CC-BY-NC-4.0" and best["Released under the MIT License."] == "MIT"
    rows = document_licenses(docs).collect()
    assert len(rows) == docs.count() and len({r.own_license for r in rows}) > 3


def test_empty(spark):
    empty = spark.createDataFrame([], "path string, text string")
    assert scan_licenses(empty).count() == 0
    rows = scan_licenses(spark.createDataFrame([(None, "All rights reserved.")], "path string, text string")).collect()
    assert len(rows) == 1 and rows[0].license is None


def test_full_texts_and_identifiers(spark):
    """Licence files by their text, with names, years and line breaks of their own, and SPDX headers."""
    notice = "Copyright (c) 2020 Some Body\n\n"
    broken = lambda t: t.replace(", ", ",\n").replace(". ", ".\n\n")
    files = [
        ("m/LICENSE", "The Licence\n\n" + notice + broken(TEXTS["MIT"])), ("m/src/x.c", "int main;" * 50), ("b2/COPYING", notice + broken(TEXTS["BSD-2-Clause"])),
        ("b3/COPYING", notice + broken(TEXTS["BSD-3-Clause"])), ("i/LICENSE", notice + broken(TEXTS["ISC"])), ("a/f.py", "# SPDX-License-Identifier: Apache-2.0\n" + "code\n" * 300),
        ("a/g.py", "// spdx-license-identifier: (gpl-3.0-or-later)\n" + "code\n" * 300), ("a/h.py", "/* SPDX-License-Identifier: Unheard-Of */\n" + "code\n" * 300), ("a/i.py", "code"),
    ]
    got = {r.path: (r.own_license, r.license, r.inherited_from) for r in scan_licenses(spark.createDataFrame(files, "path string, text string")).collect()}
    assert got == {
        "m/LICENSE": ("MIT", "MIT", None), "m/src/x.c": (None, "MIT", "m"), "b2/COPYING": ("BSD-2-Clause", "BSD-2-Clause", None), "b3/COPYING": ("BSD-3-Clause", "BSD-3-Clause", None),
        "i/LICENSE": ("ISC", "ISC", None), "a/f.py": ("Apache-2.0", "Apache-2.0", None), "a/g.py": ("GPL-3.0", "GPL-3.0", None), "a/h.py": (None, None, None), "a/i.py": (None, None, None),
    }


def test_documents_with_nulls_and_texts_equal_sql(spark, tmp_path):
    import duckdb

    from subsetsum.llm.licenses import sql

    rows = [(None, "s", "en", "Released under the MIT License."), (1, None, None, None), (2, "s", "en", ""), (3, "s", None, "x " * 100_000 + "All rights reserved."), (4, "t", "de", TEXTS["MIT"]), (5, "t", "de", "none"), (6, "s", "en", "SPDX-License-Identifier: ISC")]
    docs = spark.createDataFrame([(*r, "own") for r in rows], "doc_id long, source string, lang string, text string, license string").coalesce(1)
    docs.write.parquet(str(tmp_path / "d"))
    got = sorted(map(tuple, document_licenses(docs).collect()), key=str)
    con = duckdb.connect()
    con.sql(f"create view documents as select * from '{tmp_path}/d/*.parquet'")
    want = sorted(con.sql(f"select doc_id, own_license, own_score, license, inherited_from from ({sql()})").fetchall(), key=str)
    assert got == want and len(got) == len(rows)
    assert document_licenses(docs.limit(0)).count() == 0
