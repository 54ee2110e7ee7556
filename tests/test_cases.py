from treewindow.workloads.cases import depths


def test_depths_of_a_long_chain(spark):
    chain = [(0, "u", i, i + 1) for i in range(34)]
    got = depths(spark.createDataFrame(chain, "slide_id int, url string, spreader long, receiver long")).collect()
    assert sorted((r.node, r.root, r.depth) for r in got) == [(i, 0, i) for i in range(1, 35)]
