"""License scans by sparse TF-IDF cosine and directory inheritance (operator 1). DataFrame functions only.

Sentences that speak of a licence are compared with header templates, and whole texts that hold a phrase of a licence
text with full texts: terms weighted by how often they occur in a unit and how few of all such units hold them, cosine
over the shared terms. A sentence with an SPDX identifier names its licence itself. A document takes its best match. One
that has none inherits from the nearest directory above it that has a licence file, found by joins of path prefixes.
"""

from __future__ import annotations

import json
import math
import re
from collections import Counter

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from subsetsum.llm.common import discard, materialize

# Short statements of public licences, in the words that headers use.
TEMPLATES = {
    "Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "BSD-3-Clause": "Use of this source code is governed by a BSD 3-clause license.",
    "CC-BY-4.0": "This work is licensed under a Creative Commons Attribution 4.0 International License, CC BY 4.0.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
    "CC-BY-SA-4.0": "Licensed under CC BY-SA 4.0.",
    "GPL-2.0": "This work is licensed under the GNU General Public License, version 2.",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "LGPL-3.0": "This library is licensed under the GNU Lesser General Public License, version 3.",
    "MIT": "Released under the MIT License.",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
    "proprietary": "All rights reserved.",
}
# Full texts of public licences, without names and years.
_PERMIT = "to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software"
_BSD_OPEN = "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: "
_BSD_SOURCE = "1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. "
_BSD_BINARY = "2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. "
_BSD_NAMES = "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission. "
_BSD_CLOSE = (
    "THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS AS IS AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF "
    "MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, "
    "EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED "
    "AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."
)
TEXTS = {
    "Apache-2.0": (
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at "
        "http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, "
        "WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License."
    ),
    "BSD-2-Clause": _BSD_OPEN + _BSD_SOURCE + _BSD_BINARY + _BSD_CLOSE,
    "BSD-3-Clause": _BSD_OPEN + _BSD_SOURCE + _BSD_BINARY + _BSD_NAMES + _BSD_CLOSE,
    "GPL-3.0": (
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 "
        "of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of "
        "MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details. You should have received a copy of the GNU General Public License along with this program."
    ),
    "ISC": (
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice "
        "appear in all copies. THE SOFTWARE IS PROVIDED AS IS AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. "
        "IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN "
        "ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."
    ),
    "MIT": (
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), " + _PERMIT + ", and to permit persons to whom "
        "the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the "
        "Software. THE SOFTWARE IS PROVIDED AS IS, WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE "
        "AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING "
        "FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."
    ),
}
MARK = "licen[sc]e|copyright|rights reserved|spdx"
#: Phrases that only licence texts have; a text with one is compared as a whole.
TEXT_MARK = r"permission\s+is\s+hereby\s+granted|permission\s+to\s+use,\s+copy|redistribution\s+and\s+use\s+in\s+source|in\s+compliance\s+with\s+the\s+license|free\s+software:\s+you\s+can\s+redistribute"
BREAK = r"([.!?]) +"
TERM = "[a-z]+|[0-9]+"
SPDX = r"spdx-license-identifier:\s*\(?([a-z0-9.+-]+)"
LEAST = 0.7
#: A document is a licence file if so much of its characters lie in matched sentences, or if it matches as a whole.
FILE_SHARE = 0.2
#: Directories with more than one in so many of all files meet their heirs by a broadcast; there are fewer of them than that.
HOT_DIRECTORIES = 64


def terms(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(f"({TERM})"))


def parsed(files: DataFrame) -> DataFrame:
    """``(path, size, said, body)``: of whole texts the sentences that speak of a licence, and the text itself if it holds a phrase of a licence text."""
    low = F.lower("text")
    lines = F.split(F.regexp_replace("text", BREAK, "$1\n"), "\n", -1)
    marked = F.filter(F.transform(lines, lambda x, k: F.struct(k.alias("place"), F.trim(x).alias("statement"))), lambda s: F.lower(s["statement"]).rlike(MARK))
    return files.select("path", F.length("text").alias("size"), F.when(low.rlike(MARK), marked).alias("said"), F.when(low.rlike(TEXT_MARK), F.col("text")).alias("body"))


def statements(files: DataFrame) -> DataFrame:
    """``(path, place, statement)``: the sentences of whole texts that speak of a licence."""
    return _said(parsed(files))


def _said(rows: DataFrame) -> DataFrame:
    return rows.select("path", F.explode("said").alias("s")).select("path", "s.place", "s.statement")


def vectors(rows: DataFrame, by: list[str], text: str) -> DataFrame:
    return rows.select(*by, F.explode(terms(F.col(text))).alias("term")).groupBy(*by, "term").agg(F.count("*").alias("tf"))


def template_terms(templates: dict[str, str]) -> dict[str, Counter]:
    return {name: Counter(re.findall(TERM, text.lower())) for name, text in sorted(templates.items())}


def small_table(spark: SparkSession, rows: list[dict], schema: str) -> DataFrame:
    """A table of literal rows."""
    return spark.range(1).select(F.explode(F.from_json(F.lit(json.dumps(rows)), f"array<struct<{schema}>>")).alias("r")).select("r.*")


def match_units(units: DataFrame, templates: dict[str, str], least: float) -> DataFrame:
    """Best template of each of ``units(unit)``: ``(unit, license, score)`` of distinct ones, score at least ``least``.

    Equal units are one row with a weight, so a header that millions of files share is scored once. Frequencies are
    those of all units of the input; the driver gets those of the templates' terms, one number each.
    """
    spark = units.sparkSession
    said = materialize(units.groupBy("unit").agg(F.count("*").alias("copies")), "units")
    total = float(said.agg(F.coalesce(F.sum("copies"), F.lit(0))).first()[0])
    words = materialize(vectors(said, ["unit", "copies"], "unit"), "words")
    known = template_terms(templates)
    every = sorted({t for v in known.values() for t in v})
    listed = F.broadcast(small_table(spark, [{"term": t} for t in every], "term: string"))
    df = {r["term"]: float(r["df"]) for r in words.join(listed, "term", "left_semi").groupBy("term").agg(F.sum("copies").alias("df")).collect()}
    rarity = lambda n: math.log((1 + total) / (1 + n) + 1)
    weight = {(name, t): (1 + math.log(n)) * rarity(df.get(t, 0.0)) for name, v in known.items() for t, n in v.items()}
    norm = {name: math.sqrt(sum(weight[name, t] ** 2 for t in v)) for name, v in known.items()}
    weights = small_table(spark, [{"license": name, "term": t, "w": w, "norm": norm[name]} for (name, t), w in weight.items()], "license: string, term: string, w: double, norm: double")
    idf = small_table(spark, [{"term": t, "idf": rarity(df.get(t, 0.0))} for t in every], "term: string, idf: double")
    # Terms that no template has count as terms of one unit. The broadcast tables are as large as the templates.
    own = words.join(F.broadcast(idf), "term", "left").select("unit", "term", ((1 + F.log(F.col("tf").cast("double"))) * F.coalesce("idf", F.lit(rarity(1.0)))).alias("own"))
    length = own.groupBy("unit").agg(F.sqrt(F.sum(F.col("own") * F.col("own"))).alias("length"))
    dots = own.join(F.broadcast(weights), "term").groupBy("unit", "license", "norm").agg(F.sum(F.col("own") * F.col("w")).alias("dot"))
    scored = dots.join(length, "unit").select("unit", "license", F.round(F.col("dot") / (F.col("norm") * F.col("length")), 6).alias("score"))
    best = scored.groupBy("unit").agg(F.min(F.struct((-F.col("score")).alias("neg"), "license")).alias("b"))
    best = materialize(best.select("unit", F.col("b.license").alias("license"), (-F.col("b.neg")).alias("score")).where(F.col("score") >= least), "best")
    discard(said, words)
    return best


def identifiers(templates: dict[str, str] = TEMPLATES) -> dict[str, str]:
    """SPDX identifiers in lower case, with the usual suffixes, and the licence each names."""
    names = sorted({*templates, *TEXTS} - {"proprietary"})
    return {form.lower(): n for n in names for form in (n, f"{n}-only", f"{n}-or-later", f"{n}+")}


def match_statements(files: DataFrame, templates: dict[str, str] = TEMPLATES, least: float = LEAST) -> DataFrame:
    """Licence of each distinct statement: ``(statement, license, score)``; an SPDX identifier scores 1, a template at least ``least``."""
    return _match_said(_said(parsed(files)), templates, least)


def _match_said(said: DataFrame, templates: dict[str, str], least: float) -> DataFrame:
    best = match_units(said.select(F.col("statement").alias("unit")), templates, least)
    named = F.create_map(*[F.lit(x) for pair in identifiers(templates).items() for x in pair])
    spdx = F.try_element_at(named, F.regexp_extract(F.lower("statement"), SPDX, 1))
    told = said.select("statement", spdx.alias("license")).where("license is not null").distinct()
    rest = best.withColumnRenamed("unit", "statement").join(told.select("statement"), "statement", "left_anti")
    return told.withColumn("score", F.lit(1.0)).unionByName(rest)


def directories(path: Column) -> Column:
    """Directories above a path, nearest first: 'a/b/c' has 'a/b' and 'a'."""
    parts = F.split(path, "/", -1)
    n = F.size(parts)
    return F.when(n > 1, F.transform(F.sequence(n - 1, F.lit(1)), lambda k: F.array_join(F.slice(parts, 1, k), "/"))).otherwise(F.array().cast("array<string>"))


def scan_licenses(files: DataFrame, templates: dict[str, str] = TEMPLATES, least: float = LEAST, file_share: float = FILE_SHARE, texts: dict[str, str] = TEXTS) -> DataFrame:
    """License of each row of ``files(path, text)``; other columns are ignored.

    Returns path, own_license, own_score (null without one), license (own or inherited) and inherited_from (directory, null if own or none). A licence file is one
    that matches a full text, or whose matched sentences make up ``file_share`` of its characters; of several in a directory the licence with most files counts, then
    the first by name. Of equal scores within a file a full text counts before sentences, then the first licence by name. Null or empty text has no licence of its own; a null path
    inherits nothing and gives nothing on; repeated rows give repeated rows, and rows that share a path share what is found there. Texts are read whole at any length; an empty table gives an empty result.
    """
    rows = materialize(parsed(files), "parsed")
    said = _said(rows)
    best = _match_said(said, templates, least)
    whole = match_units(rows.where("body is not null").select(F.col("body").alias("unit")), texts, least)
    hits = said.join(best, "statement").select("path", "license", "score", "place", F.length("statement").alias("chars"), F.lit(False).alias("is_text"))
    full = rows.where("body is not null").join(whole, rows["body"] == whole["unit"]).select("path", "license", "score", F.lit(-1).alias("place"), F.col("size").alias("chars"), F.lit(True).alias("is_text"))
    own = hits.unionByName(full).groupBy("path").agg(
        F.min(F.struct((-F.col("score")).alias("neg"), (~F.col("is_text")).alias("part"), "license", "place")).alias("b"), F.sum("chars").alias("matched"), F.max("is_text").alias("is_text")
    )
    rows = rows.select("path", "size").join(own, "path", "left")
    near = F.get(directories(F.col("path")), F.lit(0))
    rows = materialize(rows.select("path", "size", F.col("b.license").alias("own_license"), (-F.col("b.neg")).alias("own_score"), "matched", "is_text", near.alias("near")), "found")
    holders = rows.where((F.col("is_text") | (F.col("matched") >= file_share * F.col("size"))) & F.col("near").isNotNull())
    votes = holders.groupBy(F.col("near").alias("directory"), F.col("own_license").alias("license")).agg(F.count("*").alias("files"))
    given = votes.groupBy("directory").agg(F.min(F.struct((-F.col("files")).alias("neg"), "license")).alias("b")).select("directory", F.col("b.license").alias("given"))
    # Distinct directories, not files, look for their nearest ancestor; files then meet one row of their own directory.
    heirs = rows.where("own_license is null and near is not null")
    homes = heirs.groupBy("near").agg(F.count("*").alias("heirs"))
    above = homes.select("near", "heirs", F.posexplode(F.concat(F.array("near"), directories(F.col("near")))).alias("steps", "directory"))
    nearest = above.join(given, "directory").groupBy("near").agg(F.min(F.struct("steps", "directory", "given")).alias("n"), F.first("heirs").alias("heirs"))
    nearest = materialize(nearest.select("near", "heirs", F.col("n.directory").alias("inherited_from"), F.col("n.given").alias("given")), "nearest")
    total = rows.count()
    hot = F.broadcast(nearest.where(F.col("heirs") * HOT_DIRECTORIES > total).drop("heirs"))  # fewer than HOT_DIRECTORIES rows
    cold = nearest.where(F.col("heirs") * HOT_DIRECTORIES <= total).drop("heirs")
    settled = rows.where("own_license is not null or near is null").select("path", "own_license", "own_score", F.lit(None).cast("string").alias("inherited_from"), F.lit(None).cast("string").alias("given"))
    wanted = heirs.join(hot.select("near"), "near", "left_anti").join(cold.hint("merge"), "near", "left").unionByName(heirs.join(hot, "near"))
    out = settled.unionByName(wanted.select(*settled.columns))
    return out.select("path", "own_license", "own_score", F.coalesce("own_license", "given").alias("license"), "inherited_from")


def document_paths(docs: DataFrame) -> DataFrame:
    """Documents as files: source / language / doc_id."""
    return docs.select("doc_id", F.concat_ws("/", F.coalesce("source", F.lit("-")), F.coalesce("lang", F.lit("-")), F.coalesce(F.col("doc_id").cast("string"), F.lit("-"))).alias("path"), "text")


def document_licenses(docs: DataFrame) -> DataFrame:
    """``scan_licenses`` over documents: doc_id (null stays null) and the result columns. Documents with the same source, language and doc_id share a path."""
    out = scan_licenses(document_paths(docs))
    name = F.element_at(F.split("path", "/", -1), -1)
    return out.select(F.when(name != "-", name).cast("long").alias("doc_id"), "own_license", "own_score", "license", "inherited_from")


def _match_sql(name: str, units: str, templates: dict[str, str]) -> list[str]:
    """Steps that end in the table ``{name}_best(unit, license, score)``."""
    values = ", ".join(f"('{k}', '{v}')" for k, v in sorted(templates.items()))
    weight = "(1 + ln(tf)) * ln((1 + total) / (1 + {df})::double + 1)"
    steps = [
        f"one as (select unit, count(*) copies from ({units}) group by 1)",
        "alls as (select coalesce(sum(copies), 0)::double total from @one)",
        f"words as (select unit, copies, term, count(*)::double tf from (select unit, copies, unnest(regexp_extract_all(lower(unit), '{TERM}')) term from @one) group by all)",
        f"tpl as (select license, term, count(*)::double tf from (select license, unnest(regexp_extract_all(lower(template), '{TERM}')) term from (values {values}) t(license, template)) group by all)",
        "df as (select term, sum(copies)::double df from @words where term in (select term from @tpl) group by 1)",
        f"model as (select license, t.term, {weight.format(df='coalesce(df, 0)')} w from @tpl t left join @df using (term), @alls)",
        "norm as (select license, sqrt(sum(w * w)) norm from @model group by 1)",
        "terms as (select distinct term, coalesce(df, 0) known from @tpl left join @df using (term))",
        f"own as (select unit, w.term, {weight.format(df='coalesce(known, 1)')} own from @words w left join @terms using (term), @alls)",
        "len as (select unit, sqrt(sum(own * own)) length from @own group by 1)",
        "scored as (select unit, license, round(sum(own * w) / (any_value(norm) * any_value(length)), 6) score from @own join @model using (term) join @norm using (license) join @len using (unit) group by 1, 2)",
        f"best as (select unit, license, score from (select *, row_number() over (partition by unit order by score desc, license) k from @scored) where k = 1 and score >= {LEAST})",
    ]
    return [(f"@{x}").replace("@", f"{name}_") for x in steps]


def sql() -> str:
    """The same result in DuckDB's SQL."""
    names = ", ".join(f"('{k}', '{v}')" for k, v in identifiers().items())
    steps = [
        "files as (select doc_id, concat(coalesce(source, '-'), '/', coalesce(lang, '-')) near, coalesce(source, '-') top, text from documents)",
        rf"""said as (select doc_id, trim(unnest(string_split(regexp_replace(text, '{BREAK}', '\1' || chr(10), 'g'), chr(10))), ' ') statement from files where regexp_matches(lower(text), '{MARK}'))""",
        f"marked as (select * from said where regexp_matches(lower(statement), '{MARK}'))",
        f"bodies as (select doc_id, text from files where regexp_matches(lower(text), '{TEXT_MARK}'))",
        *_match_sql("s", "select statement unit from marked", TEMPLATES),
        *_match_sql("t", "select text unit from bodies", TEXTS),
        f"told as (select distinct statement unit, license from marked join (values {names}) n(id, license) on id = regexp_extract(lower(statement), '{SPDX}', 1))",
        "best as (select unit, license, 1.0::double score from told union all select unit, license, score from s_best where unit not in (select unit from told))",
        "hits as (select doc_id, license, score, length(statement) chars, 1 part from marked join best on statement = unit union all select doc_id, license, score, length(text), 0 from bodies join t_best on text = unit)",
        "mine as (select doc_id, arg_min(license, (-score, part, license)) own_license, max(score) own_score, sum(chars) matched, min(part) part from hits group by 1)",
        "rows_ as (select files.*, own_license, own_score, matched, part from files left join mine on files.doc_id is not distinct from mine.doc_id)",
        f"votes as (select near directory, own_license license, count(*) files from rows_ where part = 0 or matched >= {FILE_SHARE} * length(text) group by 1, 2)",
        "given as (select directory, license given from (select *, row_number() over (partition by directory order by files desc, license) k from votes) where k = 1)",
        "select doc_id, own_license, own_score, coalesce(own_license, a.given, b.given) license, case when own_license is null then coalesce(a.directory, b.directory) end inherited_from "
        "from rows_ left join given a on rows_.near = a.directory and own_license is null left join given b on rows_.top = b.directory and own_license is null",
    ]
    return "with " + ", ".join(steps[:-1]) + " " + steps[-1]
