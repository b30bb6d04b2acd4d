"""The worked example's codes (fixed values) and helpers to compare with brute force."""

S_CODES = {"0": "001001010", "1": "001011101", "2": "011001100", "3": "101001010", "4": "101110110", "5": "101011101", "6": "101101010", "7": "111001100"}
R_CODES = {"0": "101100010", "1": "101010010", "2": "110000010"}
BITS = 9


def table(spark, codes):
    return spark.createDataFrame([(int(k), int(v, 2)) for k, v in codes.items()], "id long, code long")


def queries(spark, codes):
    return spark.createDataFrame(list(codes), "query_id long, code long")


def signed(x):
    return x - (1 << 64) if x >> 63 else x


def brute(rows, asked, h):
    return sorted((q, i, bin((a ^ b) & ((1 << 64) - 1)).count("1")) for q, a in asked for i, b in rows if a is not None and b is not None and bin((a ^ b) & ((1 << 64) - 1)).count("1") <= h)


def rows_of(df):
    return sorted(tuple(r) for r in df.collect())
