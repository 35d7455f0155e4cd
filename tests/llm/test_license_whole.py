from sparseanon.llm import license_scan

ISC = "Permission to use, copy, modify, and/or distribute this software for any purpose"


def test_rules_reach_texts_without_other_license_words(docs_of):
    texts = [ISC, "released under GFDL 1.3", "GFDL", "an expat, zlib and gnu talk", "see 2+3 and 4 + 5"]
    got = {r["doc_id"]: [f["label"] for f in r["found"]] for r in license_scan.scan(docs_of([(i, t, "en", "a") for i, t in enumerate(texts)])).collect()}
    assert got == {0: ["isc"], 1: ["gfdl-1.3"], 2: ["gfdl"], 3: [], 4: []}


def test_plus_is_or_later_and_words_keep_their_places(docs_of):
    texts = ["1+1 is 2, GPL 2+", "GPLv2+.", "LGPL-2.1+ code", "GPL 3.0 + more", "GNU General Public License v3+", "GPL 2+3", "GPL 2", "gpl 2\ue000", "copyright 2020+ x"]
    got = {r["doc_id"]: (r["n_words"], [(f["label"], f["w0"], f["w1"]) for f in r["found"]]) for r in license_scan.scan(docs_of([(i, t, "en", "a") for i, t in enumerate(texts)])).collect()}
    assert got == {
        0: (6, [("gpl-2.0-or-later", 4, 6)]),
        1: (1, [("gpl-2.0-or-later", 0, 1)]),
        2: (4, [("lgpl-2.1-or-later", 0, 3)]),
        3: (4, [("gpl-3.0-or-later", 0, 3)]),
        4: (5, [("gpl-3.0-or-later", 0, 5)]),
        5: (3, [("gpl-2.0", 0, 2)]),
        6: (2, [("gpl-2.0", 0, 2)]),
        7: (2, [("gpl", 0, 1)]),
        8: (3, [("copyright-notice", 0, 2)]),
    }
