"""The iterated step and what keeps its rounds safe."""
