from collections import Counter

import numpy as np
import pytest

from tagatlas.llm import lines, sharding


def test_common_lines_stay_once(docs_of):
    rows = [(k, f"own {k}\nshared line\n\nown again {k}", f"site{k % 10}") for k in range(20)]
    rows += [(100 + k, "few sites\nunique %d" % k, f"site{k % 3}") for k in range(30)]
    got = {r.doc_id: r for r in lines.without_boilerplate(docs_of(rows)).collect()}
    assert got[0].text == rows[0][1] and got[0].n_removed == 0
    assert got[5].text == "own 5\n\nown again 5" and (got[5].n_lines, got[5].n_removed) == (4, 1)
    assert all(got[100 + k].n_removed == 0 for k in range(30))


@pytest.mark.parametrize("sites", [2, 8, 9, 40])
def test_threshold_is_exact(docs_of, sites):
    rows = [(k * 100 + j, f"line {k}\nrest {k} {j}", f"site{j}") for k in (sites - 1, sites, sites + 1) for j in range(k)]
    got = lines.without_boilerplate(docs_of(rows), sites).where("n_removed > 0").collect()
    assert {r.doc_id // 100 for r in got} == {sites, sites + 1}


def test_copies_of_one_document_keep_their_lines_where_texts_count(docs_of):
    rows = [(k, "one text\nof two lines", f"site{k}") for k in range(30)]
    assert lines.without_boilerplate(docs_of(rows), texts=lines.SITES).where("n_removed > 0").count() == 0
    assert lines.without_boilerplate(docs_of(rows)).where("n_removed = 2").count() == 29
    mixed = rows + [(100 + k, f"of two lines\nmine {k}", f"site{k}") for k in range(lines.SITES)]
    gone = {r.doc_id: r.n_removed for r in lines.without_boilerplate(docs_of(mixed), texts=lines.SITES).collect()}
    assert gone[0] == 0 and all(gone[k] == 1 for k in [*range(1, 30), *range(100, 100 + lines.SITES)])


def test_edges(edge, empty):
    got = lines.without_boilerplate(edge).collect()
    assert len(got) == 10 and all(r.n_removed == 0 for r in got)
    assert {r.doc_id: (r.text, r.n_lines) for r in got if r.doc_id in (1, 2)} == {1: (None, 0), 2: ("", 1)}
    assert lines.without_boilerplate(empty).count() == 0
    plan = lines.without_boilerplate(edge)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Pandas" not in plan


def test_table_is_fair_and_steady():
    names = [f"s{k}" for k in range(50)]
    table = sharding.filled_table(names, 5003)
    counts = Counter(table.tolist())
    assert max(counts.values()) - min(counts.values()) <= 1
    fewer = sharding.filled_table(names[:-1], 5003)
    stayed = table != 49
    assert sharding.moved(table[stayed], fewer[stayed]) < 0.25
    heavy = Counter(sharding.filled_table(["a", "b"], 1009, [3, 1]).tolist())
    assert heavy[0] / heavy[1] == pytest.approx(3, rel=0.02)


def test_table_against_a_plain_reading():
    names, slots = ["a", "b", "c"], 13
    orders = []
    for n in names:
        at, step = sharding.preference(n, slots)
        orders.append([(at + step * k) % slots for k in range(slots)])
    table, turn = [None] * slots, 0
    while None in table:
        k = turn % 3
        table[next(s for s in orders[k] if table[s] is None)] = k
        turn += 1
    assert sharding.filled_table(names, slots).tolist() == table


@pytest.mark.parametrize(("names", "slots"), [([], 7), (["a", "a"], 7), (["a"], 8), (["a", "b", "c"], 2)])
def test_bad_tables_are_refused(names, slots):
    with pytest.raises(ValueError):
        sharding.filled_table(names, slots)


def test_placement(edge, empty, spark):
    names = [f"s{k}" for k in range(5)]
    got = sharding.placed(edge, "doc_id", names, 101).collect()
    table = sharding.filled_table(names, 101)
    assert len(got) == 10 and all(r.shard == names[table[r.slot]] for r in got)
    assert [r.slot for r in got if r.doc_id is None] == [0]
    assert len({r.shard for r in got if r.doc_id == 4}) == 1
    assert sharding.placed(empty, "doc_id", names).count() == 0
    spread = sharding.placed(spark.range(20000), "id", names).groupBy("shard").count().collect()
    assert np.std([r["count"] for r in spread]) < 200
