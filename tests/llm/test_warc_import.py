"""Archives that Spark has not written."""

import gzip

import pytest

from treesieve.llm import warc


def test_import_of_other_archives(spark, tmp_path):
    record = lambda x: b"WARC/1.1\r\nContent-Length: %d\r\n\r\n%s\r\n\r\n" % (len(x), x)
    (tmp_path / "in" / "deeper").mkdir(parents=True)
    (tmp_path / "none").mkdir()
    (tmp_path / "in" / "crawl-0001.warc.gz").write_bytes(gzip.compress(record(b"one")))
    (tmp_path / "in" / "deeper" / "crawl-0002.warc").write_bytes(record(b"two") + record(b"three"))
    (tmp_path / "in" / "part-0").write_bytes(record(b"four"))
    found = warc.import_warc(spark, str(tmp_path / "in"))
    assert sorted(bytes(r["block"]) for r in found.collect()) == [b"four", b"one", b"three", b"two"]
    with pytest.raises(FileNotFoundError):
        warc.import_warc(spark, str(tmp_path / "none"))
