"""Byte ranges: whatever the cut breaks, chunks put together are the text, and every engine finds the same."""

import pytest

from nestpath.operators.engine import PathEngine
from nestpath.operators.lex import markup
from nestpath.sources import ranges as R

TEXT = "<?xml version='1.0'?><!DOCTYPE r [<!ELEMENT r ANY>]><r>é<!-- <a> - -- > <b> --><a x='>' y=\"<q>\">1<b/>ü</a><![CDATA[<a>]] ></a>]]><?p <a> ?><c>tail &lt;</c><a>2<b>x</b></a></r>"


def cut(path, size):
    reader, state, out = R.Reader(path), R.TEXT, []
    for start in range(0, reader.size, size):
        stop = min(start + size, reader.size)
        out.append(R.own_text(reader, start, stop, state))
        data, now, behind = reader.read(start, stop - start + R.LONGEST), state & 15, 0
        for _, behind, now in R.lex_states(data, state & 15, stop - start, state >> 4):
            pass
        state = now + 16 * max(0, behind - (stop - start))
    return out


@pytest.mark.parametrize("size", [*range(12, 40), 64, 100, 1000])
def test_ranges_join_to_the_text(tmp_path, size):
    path = tmp_path / "doc.xml"
    path.write_text(TEXT, encoding="utf-8")
    parts = cut(str(path), size)
    assert "".join(parts) == TEXT
    assert [t for p in parts for t in markup(p)] == markup(TEXT)


def test_engines_agree_on_broken_ranges(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(R, "FAN_BITS", 2)
    body = "".join(f"<a x='{'>' * (k % 3)}'><!-- <b> {k} --><b>{k}</b><c/></a>" for k in range(60))
    (tmp_path / "doc.xml").write_text(f"<r>{body}</r>", encoding="utf-8")
    parts = R.range_chunks(spark, str(tmp_path), 300)
    rows = parts.collect()
    assert "".join(r["text"] for r in sorted(rows, key=lambda r: r["chunk_no"])) == f"<r>{body}</r>" and len(rows) > 8
    for mode in ("enumerate", "sequential"):
        found = PathEngine(["/r/a[c]/b"], None, mode).matches(parts)
        assert sorted(int(r["value"]) for r in found.collect()) == list(range(60))
