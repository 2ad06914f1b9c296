"""The experiment workloads, their baselines and ablations."""
