"""Published seconds per query of the four systems compared. They have to equal the published table."""

QUERIES = [f"q{n:02d}" for n in range(1, 21)]
_DBMS = [1367, 822, 1116, 1387, 1515, 224, 6133, 1564, 12463, 1022, 205, 1613, 453, 73, 98, 364, 2746, 4288, 1423, 4154]
_SPLIT_ROW = [1921, 358, 2443, 1383, 1520, 601, 1504, 1739, 6436, 1424, 715, 1606, 428, 198, 337, 385, 1426, 3130, 1397, 1100]
_SPLIT_COLUMN = [171, 118, 106, 92, 209, 102, 207, 357, 4685, 134, 263, 139, 199, 178, 235, 220, 327, 149, 482, 841]
_FLAT_FILES = [2323, 1599, 10219, 8240, 12352, 1702, 15398, 12451, 35145, None, 1780, 8200, 2147, 6550, 6743, 2092, 18493, 22530, 12491, 7972]

SECONDS = {
    "dbms": dict(zip(QUERIES, _DBMS, strict=True)),
    "split_row": dict(zip(QUERIES, _SPLIT_ROW, strict=True)),
    "split_column": dict(zip(QUERIES, _SPLIT_COLUMN, strict=True)),
    "flat_files": dict(zip(QUERIES, _FLAT_FILES, strict=True)),
}
