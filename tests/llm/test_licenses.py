import numpy as np
import pytest

from abbrjoin.llm import licenses as L
from abbrjoin.llm.queries import op10_license_scan


def brute_line(line, model, confirm=0.6):
    tells, words = set(L.telling()), L.words_of(line)
    at = {g: i for i, g in enumerate(model.features)}
    z = model.intercept.astype(float).copy()
    for g in L.grams(words, tells):
        if g in at:
            z += model.weights[at[g]]
    p = np.exp(z / model.temperature - (z / model.temperature).max())
    family = model.classes[int(np.argmax(z))]
    like = max((len(L.neighbours(words) & L.neighbours(L.words_of(t))) / len(L.neighbours(L.words_of(t))) for t in L.NOTICES.get(family, [])), default=0)
    return family, float(p.max() / p.sum()), like >= confirm


def brute(rows):
    import re

    model, tells, out = L.trained(), set(L.telling()), []
    for i, t in rows:
        lines = [x for x in re.split(L.ENDS, t or "") if tells & set(L.words_of(x))]
        got = [x for x in (brute_line(x, model) for x in lines) if x[2] and x[0] != L.UNKNOWN]
        out.append((i, sorted({x[0] for x in got}), len(lines), len(got), round(max(x[1] for x in got), 4) if got else None))
    return sorted(out, key=repr)


def digest(df):
    return sorted(((r.doc_id, list(r.families), r.n_paragraphs, r.n_confirmed, None if r.confidence is None else round(r.confidence, 4)) for r in df.collect()), key=repr)


def same(got, want):
    """Equal but for the last digits of the confidence."""
    assert [g[:4] for g in got] == [w[:4] for w in want]
    assert [g[4] or 0 for g in got] == pytest.approx([w[4] or 0 for w in want], abs=2e-4)


def test_notices_and_edges(spark):
    rows = [(i, n) for i, n in enumerate(n for f in L.NOTICES.values() for n in f)]
    rows += [(100, None), (101, ""), (101, ""), (102, "All rights reserved.\nReleased under the MIT License."), (102, "All rights reserved.\nReleased under the MIT License."), (None, "Éa licence\r\nLicensed under the Apache License, Version 2.0."), (104, "word " * 20000 + "Released under the MIT License."), *[(200 + i, s) for i, s in enumerate(L.OTHER)]]
    df = spark.createDataFrame([(*r, "k") for r in rows], "doc_id long, text string, family string")
    got = digest(L.scan(df))
    same(got, brute(rows))
    by = {r[0]: r[1] for r in got}
    for i, f in enumerate(f for f, texts in L.NOTICES.items() for _ in texts):
        assert by[i] == [f]
    assert all(not by[200 + i] for i in range(len(L.OTHER)))
    assert L.scan(df.limit(0)).count() == 0


#: Lines that the tables hold and further notices that the model has not been shown, wrapped ones among them.
UNSEEN = [
    ("This work is licensed under the GNU General Public License, version 3.", ["gpl"]),
    ("Licensed under CC BY-NC 4.0.", ["cc"]),
    ("Released under the MIT License.", ["mit"]),
    ("Licensed under the Apache License, Version 2.0.", ["apache"]),
    ("Prose before it.\nReleased under the\nMIT License.\nProse behind it.", ["mit"]),
    ("This library is distributed under the terms of the GNU Lesser\nGeneral Public License, version 2.1.", ["lgpl"]),
    ("# This program is licensed under the terms of the GNU\n# General Public License as published by\n# the Free Software Foundation.", ["gpl"]),
    ("SPDX-License-Identifier: MIT\n// SPDX-License-Identifier: Apache-2.0", ["apache", "mit"]),
    ("The MIT press released a new book under a license to print.", []),
    ("The public domain of the apache chief was closed.", []),
    ("The license of the driver was copied by the clerk.", []),
]


def test_unseen_notices_and_wrapped_lines(spark):
    known = {n for f in L.NOTICES.values() for n in f}
    assert not known & {t for t, _ in UNSEEN}
    got = digest(L.scan(spark.createDataFrame([(i, t) for i, (t, _) in enumerate(UNSEEN)], "doc_id long, text string")))
    same(got, brute([(i, t) for i, (t, _) in enumerate(UNSEEN)]))
    assert {r[0]: r[1] for r in got} == {i: f for i, (_, f) in enumerate(UNSEEN)}


def test_whole_table(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    same(digest(op10_license_scan(spark, sf)), brute(rows))


def test_no_python_in_plan(spark, sf):
    plan = op10_license_scan(spark, sf)._jdf.queryExecution().toString()
    assert not any(w in plan for w in ("Python", "Pandas", "Arrow"))
