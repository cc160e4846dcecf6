"""Systems, experiment workloads and their SQL oracles."""
