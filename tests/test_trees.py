from treecorr.sources import trees

SF = "/root/testdata/sf0.001"


def test_title_and_lines_hold_the_whole_text(spark):
    found = trees.leaves(spark, SF, "doc").filter("path IN ('db/doc/title', 'db/doc/body/line')")
    held = {}
    for r in found.collect():
        held.setdefault(r["entity"], {})[0 if r["path"] == "db/doc/title" else r["dewey"][-1] - trees.MANY + 1] = r["value"]
    texts = {r["doc_id"]: r["text"] for r in trees.table(spark, SF, "documents").collect() if (r["text"] or "").strip()}
    assert any(len(t.split("\n")[0].split(" ")) > 12 for t in texts.values())
    for key, text in texts.items():
        parts = held[key]
        assert [w for n in sorted(parts) for w in parts[n].split()] == text.split()
