"""Numeric kernels that run inside one group: possible worlds, spanning trees, whole simulated runs."""
