"""Input folders of the tests."""

SMALL, MIDDLE = "/root/testdata/sf0.001", "/root/testdata/sf0.01"
