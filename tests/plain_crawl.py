"""The self-learning crawl in plain Python over dictionaries, as brute force for the engine's."""

from __future__ import annotations

from collections import defaultdict
from math import log, sqrt

NOTHING = "ROOT/OTHERS"


def real(topic):
    return topic is not None and not topic.endswith("OTHERS") and topic != "ROOT"


def domain(host):
    return ".".join(host.split(".")[-3:])


class PlainModel:
    """tf-idf over the local documents, MI features, full-batch sub-gradient steps."""

    def __init__(self, postings, training, local, select=2000, pre=5000, cost=0.05, steps=5):
        """postings {doc: {term: tf}}, training [(topic, doc)] of siblings, local: stored documents."""
        self.postings = postings
        docs = {d for d in local} | {d for _, d in training}
        df = defaultdict(int)
        for d in docs:
            for term in postings.get(d, ()):
                df[term] += 1
        self.idf = {term: log(len(docs) / n) for term, n in df.items()}
        sizes, cells, tfs, n_x = defaultdict(set), defaultdict(int), defaultdict(int), defaultdict(int)
        for topic, d in training:
            sizes[topic].add(d)
            for term, tf in postings.get(d, {}).items():
                cells[topic, term] += 1
                tfs[topic, term] += tf
                n_x[term] += 1
        n = sum(map(len, sizes.values()))
        self.weights, self.bias, self.norm = {}, {}, {}
        for topic in sizes:
            terms = sorted((-tfs[topic, w], w) for tp, w in cells if tp == topic)[:pre]
            mi = {w: cells[topic, w] / n * log(cells[topic, w] * n / (n_x[w] * len(sizes[topic]))) for _, w in terms}
            chosen = set(sorted(mi, key=lambda w: (-round(mi[w], 12), w))[:select])
            x = [(1 if tp == topic else -1, {**{f: w for f, w in self.vector(d).items() if f in chosen}, "(bias)": 1.0}) for tp, d in training]
            pos = sum(y == 1 for y, _ in x)
            k = {1: len(x) / (2 * pos) if pos else 0, -1: len(x) / (2 * (len(x) - pos)) if len(x) > pos else 0}
            w = defaultdict(float)
            for y, v in x:
                for f, value in v.items():
                    w[f] += cost * k[y] * y * value
            for t in range(2, steps + 1):
                g = defaultdict(float)
                for y, v in x:
                    if round(y * sum(w[f] * value for f, value in v.items()), 9) < 1:
                        for f, value in v.items():
                            g[f] += k[y] * y * value
                w = defaultdict(float, {f: (1 - 1 / t) * w[f] + cost / t * g[f] for f in w})
            self.bias[topic] = w.pop("(bias)")
            self.weights[topic], self.norm[topic] = dict(w), sqrt(sum(v * v for v in w.values()))

    def vector(self, d):
        v = {term: tf * self.idf[term] for term, tf in self.postings.get(d, {}).items() if self.idf.get(term)}
        size = sqrt(sum(w * w for w in v.values()))
        return {f: w / size for f, w in v.items()}

    def decisions(self, d):
        v = self.vector(d)
        f = {topic: sum(w.get(x, 0.0) * y for x, y in v.items()) + self.bias[topic] for topic, w in self.weights.items()}
        return f, {topic: x / self.norm[topic] if self.norm[topic] else 0.0 for topic, x in f.items()}

    def assign(self, d):
        f, conf = self.decisions(d)
        yes = sorted((-round(conf[topic], 9), topic) for topic, x in f.items() if round(x, 9) > 0)
        return (yes[0][1], conf[yes[0][1]]) if yes else (NOTHING, max(conf.values()))


class PlainCrawl:
    def __init__(self, pages, links):
        """pages {node: row with host, site, url_key, resource, n_bytes, url_ok, fetched, typed}, links [(src, dst)]."""
        self.pages, self.out = pages, defaultdict(set)
        for s, d in links:
            if s != d:
                self.out[s].add(d)
        self.hosts, self.log, self.round = {}, [], 0
        self.reset({})

    def reset(self, queue):
        self.queue, self.visited, self.prints = dict(queue), {}, []

    def run(self, classify, focus, order, batch, phase, share=0.0, max_pages=None, max_depth=None, domains=None, per_host=None, per_domain=None, slots=1, tunnel_max=2, retries=3, reopen=True):
        self.reopen = reopen
        while True:
            budget = max(batch, int(share * len(self.queue))) if share else batch
            if max_pages is not None:
                budget = min(budget, max_pages - len(self.visited))
                if budget <= 0:
                    return
            taken = self.batch(order, budget if share else min(budget, 1000), budget, max_depth, domains, per_host and per_host * slots, per_domain and per_domain * slots)
            if not taken:
                return
            self.fetch(taken, classify, focus, phase, tunnel_max, retries)

    def batch(self, order, limit, budget, max_depth, domains, per_host, per_domain):
        rows = [(tp, n, *x) for (tp, n), x in self.queue.items() if not self.hosts.get(x[3], (0, False))[1]]
        if domains is not None:
            rows = [r for r in rows if domain(r[5]) in domains]
        if max_depth is not None:
            rows = [r for r in rows if r[3] <= max_depth]
        best = lambda r: -round(r[2], 9)
        rows.sort(key={"depth_first": lambda r: (-r[3], best(r), r[1]), "prioritised_breadth": lambda r: (best(r), r[3], r[1])}[order])
        for key, quota in ((lambda r: r[5], per_host), (lambda r: domain(r[5]), per_domain)):
            if quota is not None:
                used, kept = defaultdict(int), []
                for r in rows:
                    used[r[0], key(r)] += 1
                    if used[r[0], key(r)] <= quota:
                        kept.append(r)
                rows = kept
        used, one = defaultdict(int), {}
        for r in rows:
            used[r[0]] += 1
            if used[r[0]] <= limit:
                way = (r[4], best(r), r[0])
                if r[1] not in one or way < one[r[1]][0]:
                    one[r[1]] = (way, r)
        return sorted((r for _, r in one.values()), key=lambda r: (best(r), r[1]))[:budget]

    def outcomes(self, rows, retries):
        """What a fetch of each row's page comes to: keys of earlier pages count, and those of the batch in its order."""
        out, left = {}, [r[1] for r in rows]

        def sieve(nodes, key):
            seen, kept = {key(x) for x in self.prints}, []
            for n in nodes:
                if key(self.pages[n]) not in seen:
                    seen.add(key(self.pages[n]))
                    kept.append(n)
            return kept

        a = sieve(sieve(left, lambda p: p["url_key"]), lambda p: (p["site"], p["resource"]))
        good = [n for n in a if self.pages[n]["fetched"] and self.pages[n]["typed"]]
        kept = set(sieve(good, lambda p: (p["site"], p["n_bytes"])))
        for n in left:
            p = self.pages[n]
            out[n] = "duplicate" if n not in a else "failed" if not p["fetched"] else "type" if not p["typed"] else "stored" if n in kept else "duplicate"
        run = {}
        for n in left:
            if out[n] != "duplicate":
                run.setdefault(self.pages[n]["host"], []).append(out[n] == "failed")
        for h, failed in run.items():
            tail = len(failed) if all(failed) else failed[::-1].index(False)
            n = tail + (self.hosts.get(h, (0, False))[0] if all(failed) else 0)
            self.hosts[h] = (n, self.hosts.get(h, (0, False))[1] or n >= retries)
        self.prints += [self.pages[n] for n in kept]
        return out

    def fetch(self, taken, classify, focus, phase, tunnel_max, retries):
        new = [r for r in taken if r[1] not in self.visited]
        came = self.outcomes(new, retries)
        found, seen = {}, {}
        for topic, node, priority, depth, tunnel, host, _ in taken:
            fresh = node in came
            if fresh:
                outcome = came[node]
                here, conf = classify(node) if outcome == "stored" else (NOTHING, 0.0)
            else:
                _, here, conf, _, outcome = self.visited[node]
            ok = outcome == "stored" and real(here) and (focus == "soft" or here == topic)
            after = 0 if ok or outcome != "stored" else tunnel + 1
            seen[node] = (after, here, conf, ok, outcome)
            links = len(self.out[node]) if outcome == "stored" and fresh else 0
            self.log.append((self.round, phase, node, outcome if fresh else "again", ok, depth, tunnel, links))
            if outcome == "stored" and after <= tunnel_max:
                give = (here if ok else topic, max(conf, 0.0) if ok else priority * 0.5)
                for dst in self.out[node]:
                    if dst in self.pages and self.pages[dst]["url_ok"]:
                        found.setdefault((give[0], dst), []).append((give[1], depth + 1, after, self.pages[dst]["host"], node))
        for node, s in seen.items():
            if node not in self.visited or s[0] < self.visited[node][0]:
                self.visited[node] = s
        for topic, node, *_ in taken:
            self.queue.pop((topic, node), None)
        shut = lambda node, tunnel: node in self.visited and not (self.reopen and self.visited[node][0] > 0 and tunnel + 1 < self.visited[node][0])
        self.queue = {k: x for k, x in self.queue.items() if not shut(k[1], x[2])}
        for (topic, node), ways in found.items():
            ways = [w for w in ways if not shut(node, w[2])]
            if (topic, node) in self.queue:
                ways.append(self.queue[topic, node])
            if ways:
                tunnel, depth, src = min((w[2], w[1], w[4]) for w in ways)
                self.queue[topic, node] = (max(w[0] for w in ways), depth, tunnel, min(w[3] for w in ways), src)
        self.round += 1


def plain_hubs(base, links, iters=5, max_pred=50, n=20):
    """[(node, hub)] of one topic, the best first."""
    hub = plain_hits(base, links, iters, max_pred)[1]
    return sorted(((k, v) for k, v in hub.items() if round(v, 9) > 0), key=lambda x: (-round(x[1], 9), x[0]))[:n]


def plain_authorities(base, links, iters=5, max_pred=50, n=20):
    auth = plain_hits(base, links, iters, max_pred)[0]
    return [k for k, _ in sorted(((k, v) for k, v in auth.items() if round(v, 9) > 0), key=lambda x: (-round(x[1], 9), x[0]))[:n]]


def plain_hits(base, links, iters, max_pred):
    """(authority, hub) scores; base {node: confidence}, edges weighed by the confidence at their ends."""
    edges = {(s, d) for s, d in links if s != d}
    nodes, preds = set(base), defaultdict(list)
    for s, d in sorted(edges):
        if s in base:
            nodes.add(d)
        preds[d].append(s)
    for d in base:
        nodes.update(preds[d][:max_pred])
    inner = [(s, d) for s, d in edges if s in nodes and d in nodes]
    hub, weight = {s: 1.0 for s, _ in inner}, lambda x: max(base.get(x, 0.0), 0.0)

    def unit(x):
        z = sqrt(sum(v * v for v in x.values()))
        return {k: v / z if z > 0 else 0.0 for k, v in x.items()}

    for _ in range(iters):
        auth = defaultdict(float)
        for s, d in inner:
            auth[d] += weight(s) * hub[s]
        auth = unit(auth)
        hub = defaultdict(float)
        for s, d in inner:
            hub[s] += weight(d) * auth[d]
        hub = unit(hub)
    return (auth if inner else {}), hub


def plain_portal(pages, links, postings, training, seeds, topic, batch=300, learning=200, tenth=None):
    """(crawl after the harvest, training before and after, log length at the pause)."""
    crawl = PlainCrawl(pages, links)
    start = {(topic, n): (1.0, 0, 0, pages[n]["host"], -1) for n in seeds}
    crawl.reset(start)
    model = PlainModel(postings, training, ())
    crawl.run(model.assign, "sharp", "depth_first", batch, "learning", max_pages=learning, max_depth=4, domains={domain(pages[n]["host"]) for n in seeds}, per_host=2, per_domain=5, slots=32)
    kept = {n: x for n, x in crawl.visited.items() if x[4] == "stored"}
    hubs = plain_hubs({n: x[2] for n, x in kept.items() if x[1] == topic}, links)
    had = {d for _, d in training}
    after = training + [(x[1], n) for n, x in kept.items() if n not in had and (real(x[1]) or x[1] == "OTHERS")]
    model = PlainModel(postings, after, kept)
    crawl.reset({**start, **{(topic, n): (2.0 - 1.0 + h, 0, 0, pages[n]["host"], -1) for n, h in hubs if n in pages}})
    options = dict(focus="soft", order="prioritised_breadth", batch=batch, phase="harvesting", share=0.25, per_host=2, per_domain=5, slots=32)
    crawl.run(model.assign, **options, max_pages=tenth)
    pause = len(crawl.log)
    crawl.run(model.assign, **options)
    return crawl, after, pause
