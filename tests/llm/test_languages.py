from setsim.llm import langid


def test_more_than_64_languages():
    names = [f"l{i:03d}" for i in range(150)]
    texts = {n: [" ".join(chr(0x4E00 + 30 * i + (7 * j + k) % 30) * 2 for k in range(40)) for j in range(5)] for i, n in enumerate(names)}
    filters = langid.fit(texts)
    assert filters.languages == names
    assert [p[0] for p in filters.predict([texts[n][0] for n in names])] == names
