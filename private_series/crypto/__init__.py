"""Additively homomorphic encryption with threshold opening, its codec, and a stand-in for tests of the protocol."""
