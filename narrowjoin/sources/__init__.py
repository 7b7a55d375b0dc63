"""Relations, instances, workloads and front ends."""
