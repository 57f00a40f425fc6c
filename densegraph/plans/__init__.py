"""Experiment workloads and the relational surroundings, as registered queries."""
