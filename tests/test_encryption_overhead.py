"""The encryption overhead is that of whole tables under all three set-ups."""

from veil.workloads import extras


def test_asymsplit_encrypts_every_table(spark):
    rows = {r.name: r for r in extras.QUERIES["encryption_overhead"](spark, "/root/testdata/sf0.001").collect()}
    assert len(rows) == 8
    # bytes of ciphertexts a row, which don't compress: 256 for a sum's column and 2 * 128 for a product's
    for name, columns in {"lineitem": 5, "orders": 1, "customer": 1, "supplier": 1, "part": 2, "nation": 0, "region": 0, "events": 2}.items():
        r = rows[name]
        assert r.asym_bytes > 256 * columns * r.n and r.asym_sec > 0, name
