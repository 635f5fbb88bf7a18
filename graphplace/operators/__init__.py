"""Graph kernels as DataFrame operators."""
