from motif_engine.plans import catalog, orbits


def test_catalog_has_the_known_counts():
    found = catalog.motifs()
    assert [sum(m.n == n for m in found) for n in (2, 3, 4, 5)] == [1, 2, 6, 21]
    assert sum(len(orbits.detect(m)) for m in found) == 73
    assert len({m.name for m in found}) == 30


def test_orbits_are_classes_of_swaps():
    for m in catalog.motifs():
        classes = {}
        for p in m.automorphisms():
            for a in range(m.n):
                classes.setdefault(a, set()).add(p[a])
        assert orbits.swaps(m) == {frozenset((a, b)) for a, c in classes.items() for b in c}


def test_depths_of_the_named_patterns():
    depths = lambda name: sorted((o.size, o.depth) for o in orbits.detect(catalog.motif(name)))
    assert depths("triangle") == [(3, 1)]
    assert depths("tailed_triangle") == [(1, 1), (1, 2), (2, 2)]
    assert depths("tail2_triangle") == [(1, 2), (1, 2), (1, 3), (2, 3)]
    assert depths("bow_tie") == [(1, 1), (4, 2)]
    assert sorted(d for _, d in depths("tailed_diamond")) == [2, 2, 3, 3]


def test_expansion_degrees_and_lattice():
    assert all(n <= 4 for m in catalog.motifs() for o in orbits.detect(m) for _, n in orbits.expansion_plan(o.shape))
    nodes = orbits.lattice([catalog.motif(n) for n in catalog.INDEXED])
    for n in nodes:
        assert (n.parent is None) == (n.shape.depth == 1)
        if n.before is not None:
            assert len(nodes[n.before].shape.pattern.edges) <= len(n.shape.pattern.edges)
    assert orbits.choose_source(nodes[-1], {i: i for i in range(len(nodes))}) is not None
    assert [m.name for m in catalog.quasi_cliques(4)] == ["clique4"]
