"""The balancer's operators: sampling, load model, splitting, packing, routing, reducing, measuring."""
