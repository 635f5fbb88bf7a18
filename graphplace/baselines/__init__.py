"""Serial baselines, one thread of Python and NumPy; also the exact order of placement inside a simulator task."""
