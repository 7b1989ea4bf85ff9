"""Recursive products: recipes as data, engines, leaf kernels, schedules."""
