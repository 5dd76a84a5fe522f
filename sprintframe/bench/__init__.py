"""Experiment workloads: sweeps, phase timings and the splitter simulation."""
