from relmend.llm import license_scan


def test_every_voted_place_is_checked_and_reported():
    index = license_scan.RareTokenIndex(license_scan.library(), 10, {})
    broken, true = "licensed under the apache software version 2 0", "licensed under the apache license v 2 0"
    for text, places in ((f"{broken} x y {true}", [10]), (f"{true} x {true}", [0, 9]), (broken, [])):
        got = index.scan(text)
        assert [first for label, first, _ in got["spans"] if label == "apache-2.0"] == places
        assert ("apache-2.0" in got["labels"]) == bool(places)
