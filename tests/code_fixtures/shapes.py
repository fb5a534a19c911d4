"""Functions of many kinds for the code analyser."""

import functools
import random

import numpy as np

RATE = 3


def pure(x):
    return x + 1


def deepest(x):
    return x * RATE


def middle(x):
    return deepest(x) + 1


def outer(x):
    return middle(x) - 1


def unused_neighbour(x):
    return x


def with_default(x, k=[1, 2]):  # noqa: B006
    return x + len(k)


def closing_over(k):
    def inner(x):
        return x + k

    return inner


twice = lambda x: pure(x) * 2
part = functools.partial(pure, 5)


class Base:
    def cost(self, x):
        return x


class First(Base):
    def cost(self, x):
        return x + 1


class Second(Base):
    def cost(self, x):
        return x + 2


def virtual(x, thing=Base):
    return thing().cost(x)


def even(n):
    return n == 0 or odd(n - 1)


def odd(n):
    return n != 0 and even(n - 1)


def uses_numpy(x):
    return np.abs(x)


def evaluates(x):
    return eval(x)  # noqa: S307


def reflects(x, name):
    return getattr(x, name)


def unsteady(x):
    return x + random.random()
