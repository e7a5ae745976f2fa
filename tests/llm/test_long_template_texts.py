from relmend.llm import wrappers


def test_texts_that_differ_late_are_slots():
    same = "all pages begin like this " * 12
    pages = [f"<h1>{same}</h1><p>{same} but page {n} ends so</p>" for n in range(4)]
    one, other = wrappers.Wrapper(), wrappers.Wrapper()
    for n, page in enumerate(pages):
        tokens = wrappers.stream(page)
        (one if n < 2 else other).merge(wrappers.Wrapper.of([t[0] for t in tokens], [t[1] for t in tokens]))
    one = wrappers.Wrapper.load(one.dump())
    one.merge(wrappers.Wrapper.load(other.dump()))
    for n, page in enumerate(pages):
        assert wrappers.main_text(page, one) == f"{same}but page {n} ends so"
