"""Logical plans of the methods: grounded workloads, graph phases, locks, conditions, triggers."""
