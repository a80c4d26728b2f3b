"""Frontier methods: batch, progressive, online and round-parallel."""
