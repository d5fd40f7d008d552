"""Terms that disclose, against a plain count over whole documents."""

import re

from planpress.llm import pii


def test_terms_anywhere_in_the_document(spark):
    gap = "please write today to nobody " * 10
    rows = [f"Zorbax{'' if k else ' Zorbax'} {gap} mail q@x.org" for k in range(3)] + ["mail r@y.org Quellin", "Quellin r@y.org", "r@y.org Quellin"]
    rows += [gap + f"number mail {k}" for k in range(60)]
    df = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    got = {r.doc_id: r.spans for r in pii.detect(df).collect()}
    for k, text in enumerate(rows[:6]):
        want = [f"term:{m.start()}:{m.end()}" for m in re.finditer("Zorbax|Quellin", text)]
        assert got[k].split(",")[1:] == want
    assert not any(got[k] for k in range(6, len(rows)))
    clean = [r.text for r in pii.sanitise(df).collect()]
    assert not any("Zorbax" in t or "Quellin" in t for t in clean)
