"""Random nested sets over few atoms, so that collisions happen."""

from nestspark.functions.model import NestedSet


def one(rng, height=3, atoms="abc", least=0):
    leaves = [rng.choice(atoms) for _ in range(rng.randint(least, 2))]
    kids = [one(rng, height - 1, atoms, least) for _ in range(rng.choice([0, 1, 1, 2, 3]) if height else 0)]
    return NestedSet.of([*leaves, *kids])
