"""What mixture-split discovery is compared with: inference by label sets, by key sets, density clustering, and a detour over JSON."""
