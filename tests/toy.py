"""The eight-instance hand fixture: similarities, draw order, expected groups."""

PAIRS = {(1, 2): 0.90, (1, 3): 0.62, (1, 7): 0.55, (1, 8): 0.55, (3, 4): 0.70, (3, 6): 0.58, (4, 5): 0.85, (6, 7): 0.68, (6, 8): 0.64, (1, 4): 0.35, (1, 6): 0.40, (4, 6): 0.30}
ORDER = [1, 4, 6, 2, 3, 5, 7, 8]
T1, T2 = 0.8, 0.4
IDS = range(1, 9)


def sim(a, b):
    return PAIRS.get((min(a, b), max(a, b)), 0.1)


def frames(spark):
    inst = spark.createDataFrame([(i, ORDER.index(i)) for i in IDS], "instance_id long, place int")
    known = spark.createDataFrame([(a, b, sim(a, b)) for a in IDS for b in IDS if a != b], "src long, dst long, sim double")
    return inst, known, known.where(f"sim > {T2}")
