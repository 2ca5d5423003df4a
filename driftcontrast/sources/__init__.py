"""Inputs and outputs: tables, features, panes, workloads, simulation, sinks."""
