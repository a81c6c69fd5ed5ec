"""Tables, the derived register, and the workload mixes."""
