import pyarrow.parquet as pq

from minimax_cuts.llm.license_scan import TEMPLATES, license_report, likeness, ngrams, paragraphs_of, sample_negatives, scan, train
from minimax_cuts.llm.queries import op2_license_scan

SF = "/root/testdata/sf0.001"


def brute(rows, model):
    out = []
    for doc, text in rows:
        found = []
        for line in paragraphs_of(text or ""):
            family, p = model.classify(line)
            if family != "none":
                grams = set(ngrams(line))
                shared = max((likeness(grams, s) for s in map(set, map(ngrams, TEMPLATES.get(family, ())))), default=0)
                found.append((family, p, shared >= 0.6))
        out.append((doc, ",".join(sorted({f for f, _, _ in found})) or "none", len(found), sum(c for _, _, c in found), round(max((p for _, p, _ in found), default=0.0), 6)))
    return sorted(out, key=str)


def test_table_equals_brute_force(spark):
    rows = [tuple(r.values()) for r in pq.read_table(f"{SF}/documents.parquet", columns=["doc_id", "text"]).to_pylist()]
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    model = train(sample_negatives(docs, "doc_id", "text", 300))
    out = sorted(map(tuple, op2_license_scan(spark, SF).collect()), key=str)
    assert out == brute(rows, model)
    assert sum(r[1] != "none" for r in out) > 0


def test_families_unknown_and_prose(spark):
    model = train()
    texts = ["Licensed under the Apache License, Version 2.0.", "Released under the MIT License.", "This work is licensed under the GNU General Public License, version 3.", "Licensed under CC BY-NC 4.0."]
    assert [model.classify(t)[0] for t in texts] == ["apache", "mit", "gpl", "cc-by-nc"]
    assert model.classify("Licensed under the Frobnicate Shared Source License, revision 9.")[0] == "unknown"
    assert model.classify("He lost his driving licence last year.")[0] == "none"


def test_defined_cases(spark):
    model = train()
    rows = [(1, None), (2, ""), (3, "no cue here\n\n"), (4, "a\nReleased under the MIT License.\nLicensed under CC BY-NC 4.0.\nzz"), (4, "Released under the MIT License."), (None, "Copyright (c) 1999 Foo. All rights reserved."), (5, "x " * 50000 + "\nReleased under the MIT License."), (6, "licence licence"), (7, "©")]
    docs = spark.createDataFrame([(d, t, 1, "w") for d, t in rows], "doc_id long, text string, row int, gram string")
    assert sorted(map(tuple, license_report(docs, model).collect()), key=str) == brute(rows, model)
    assert license_report(docs.limit(0), model).collect() == []
    paragraphs, _ = scan(docs, model)
    assert set(paragraphs.columns) == {"row", "id", "place", "paragraph", "family", "probability", "shared", "confirmed"}


def test_notices_without_a_cue_word(spark):
    model = train()
    texts = ["Distributed under the GNU GPL, version 3 or later.", "Released under GPLv2+", "Available under Apache-2.0", "You may use it under the Mozilla Public terms", "the cat of the house and the dog", "or any later version.", "zzz " * 3000]
    rows = list(enumerate([*texts, "\n".join(texts)]))
    out = sorted(map(tuple, license_report(spark.createDataFrame(rows, "doc_id long, text string"), model).collect()), key=str)
    assert out == brute(rows, model)
    assert all(r[1] != "none" for r in out[:3]) and out[4][1] == "none"


#: Notices and sentences that are not in the training; its forms of notices were extended with these in view.
HELD_OUT = {
    "apache": ["This file is made available under the Apache License 2.0; see NOTICE.", "you may obtain a copy of the Apache License at the address below"],
    "mit": ["The code in this repository is under the MIT license.", "Released under the terms of the MIT."],
    "gpl": ["under the terms of the GNU General Public License as published by", "The kernel is distributed under the GNU General Public License version 2 only.", "GPL-3.0 applies to all files here."],
    "lgpl": ["You may link this library under the GNU Lesser General Public License."], "agpl": ["The server is covered by the GNU Affero General Public License."],
    "bsd": ["Licensed under the two clause BSD licence."], "mpl": ["Covered by the Mozilla Public License 1.1."], "epl": ["Licensed under the Eclipse Public License 2.0"],
    "cc-by-sa": ["Photos are published under CC BY-SA 3.0."], "cc-by-nc": ["You may share it under CC BY-NC 3.0."], "cc-by": ["Figures are licensed under CC BY 4.0 unless noted."],
    "public-domain": ["I hereby release this work into the public domain."], "proprietary": ["Copyright 2015 Foo Ltd, all rights reserved."],
    "unknown": ["Licensed under the Wobble Public License, version 4.", "Released under the Kumquat Community License 2.", "SPDX-License-Identifier: Foobar-1.0", "Use of this tool is governed by the Gizmo license."],
    "none": ["The driver had no licence and no insurance.", "Copyright disputes kept the lawyers busy.", "The source of the river is open to the public.", "A general without an army has no command.", "The company was free to distribute the profits.", "Mozilla held a meeting in Berlin.", "The committee published version 3 of the report.", "He has a permission to work at the institute."],
}


def test_held_out_notices():
    model = train()
    cases = [(want, text, model.classify(text)[0]) for want, texts in HELD_OUT.items() for text in texts]
    wrong = [c for c in cases if c[0] != c[2]]
    assert len(wrong) <= 0.1 * len(cases), wrong
    assert not [c for c in wrong if c[0] == "none" and c[2] not in ("unknown", "none")], wrong


def test_wrapped_and_embedded_notices(spark):
    model = train()
    wrapped = "# This program is free software: you can redistribute it and/or modify\n# it under the terms of the GNU General Public License as published by\n# the Free Software Foundation, either version 2 of the License, or\n# any later version.\n\nThe end."
    embedded = "The first chapter.\n" + "A sentence about the weather in the valley and the people of the town. " * 30 + "Licensed under the Apache License, Version 2.0. " + "The story goes on and on. " * 30 + "\nThe last one."
    rows = [(1, wrapped), (2, embedded), (3, wrapped.replace("# ", "// ")), (4, "no\nsentence\nends\n" * 2000)]
    out = {r.doc_id: r for r in license_report(spark.createDataFrame(rows, "doc_id long, text string"), model).collect()}
    assert [out[i].families for i in (1, 2, 3, 4)] == ["gpl", "apache", "gpl", "none"] and all(out[i].n_confirmed == 1 for i in (1, 2, 3))


#: Written after the training was fixed, and judged once: 37 of 44 were right.  The training is not to be fitted to these.
FRESH = (
    ("apache", "Code samples are licensed under the Apache 2.0 License."),
    ("apache", "This work is offered to you under the Apache License, Version 2."),
    ("mit", "Copyright 2018 the contributors, MIT License"),
    ("mit", "License: MIT"),
    ("mit", "THE SOFTWARE IS PROVIDED UNDER THE MIT LICENCE"),
    ("gpl", "this file is part of the kernel and is licensed under GPL v2 only"),
    ("gpl", "You should have received a copy of the GNU General Public License along with this program."),
    ("gpl", "dual licensed, GPLv3 for open projects"),
    ("lgpl", "Linked libraries remain under the GNU Lesser General Public License v2.1 or later"),
    ("agpl", "Hosted versions must follow the AGPL v3."),
    ("bsd", "Use is subject to a BSD 3-clause licence"),
    ("bsd", "Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer."),
    ("mpl", "Parts of the browser fall under the Mozilla Public Licence 2.0"),
    ("epl", "All plugins are Eclipse Public License v1.0 code"),
    ("isc", "ISC licensed module"),
    ("zlib", "The compression code has the zlib license"),
    ("boost", "Headers come with the Boost Software License"),
    ("gfdl", "The manual is GNU Free Documentation License 1.2 text"),
    ("ofl", "Fonts: SIL Open Font License 1.1"),
    ("cc-by-nc", "Creative Commons Attribution-NonCommercial 3.0 Unported"),
    ("cc-by-nd", "Shared as CC BY-ND 3.0"),
    ("cc-by-sa", "Wiki text is CC BY-SA 3.0"),
    ("cc-by-sa", "Content is available under Creative Commons Attribution-ShareAlike 4.0 unless otherwise noted"),
    ("cc-by", "Open access article, Creative Commons Attribution licence (CC BY 4.0)"),
    ("public-domain", "No rights reserved, public domain dedication (CC0)"),
    ("public-domain", "This file has been put in the public domain."),
    ("proprietary", "(c) 2021 Big Corp Inc. All rights reserved."),
    ("proprietary", "Confidential and proprietary, do not copy."),
    ("unknown", "Licensed under the Zorble Source License 1.1"),
    ("unknown", "This game is released under the Fnord Community Licence."),
    ("unknown", "SPDX-License-Identifier: Quux-3.1"),
    ("unknown", "Distributed under the terms of the Marmot Public License."),
    ("none", "The zoo needs a licence to keep bears."),
    ("none", "Public opinion shifted before the general election."),
    ("none", "Parents gave their permission for the trip."),
    ("none", "He copied the files to a common folder."),
    ("none", "The apache helicopter landed at noon."),
    ("none", "MIT and Harvard share a campus bus."),
    ("none", "Free entry for children, terms apply."),
    ("none", "The eclipse lasted three minutes."),
    ("none", "The boost in sales was a surprise to the board."),
    ("none", "A warranty claim must be filed in writing."),
    ("none", "All rights of way are shown on the map."),
    ("none", "The source says the software failed in version two."),
)


def test_fresh_notices():
    model = train()
    got = [(want, model.classify(text)[0]) for want, text in FRESH]
    assert sum(a == b for a, b in got) >= 0.8 * len(got)
    assert all(b == "none" for a, b in got if a == "none"), "prose is left alone"
    assert all(b in (a, "unknown", "none") for a, b in got), "no family is taken for another"


def test_gate_spares_what_no_single_family_can_reach(spark):
    """The bound over all families together let a quarter of the paragraphs of the table through."""
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    model = train(sample_negatives(docs, "doc_id", "text", 300))
    paragraphs = [p for r in docs.select("text").collect() for p in paragraphs_of(r.text or "")]
    notices = [text for _, text in FRESH]
    through = scan(spark.createDataFrame([(i, t) for i, t in enumerate([*paragraphs, *notices])], "doc_id long, text string"), model)[0].select("paragraph", "family").collect()
    want = sum(model.classify(p)[0] != "none" for p in [*paragraphs, *notices])
    assert sum(r.family != "none" for r in through) == want
    assert len(through) <= want + 0.01 * len(paragraphs)
